"""What is exploded from a stored table is never gathered in the driver."""

import re

import pytest

import __spark_entry__ as entry
from lexigram.operators import measures
from tests.conftest import SF


def gathered(df):
    """Subtrees of the plan below exchanges that broadcast."""
    lines = df._jdf.queryExecution().executedPlan().toString().split("\n")
    depth = [len(re.match(r"[ :+-]*", x).group()) for x in lines]
    for i, x in enumerate(lines):
        if "BroadcastExchange" in x:
            end = next((j for j in range(i + 1, len(lines)) if depth[j] <= depth[i]), len(lines))
            yield "\n".join(lines[i:end])


@pytest.mark.parametrize("name", ["docs_all_of", "repeat_query", "rotation_ranges_relational", "substring_query", "column_c_name", "rotation_simple", "overlap_false_match", "repeat_batch"])
def test_nothing_exploded_is_gathered(spark, name):
    found = entry.queries()[name](spark, SF)
    assert not [x for x in gathered(found) if "Generate explode" in x and "FileScan" in x]


def executed(plan):
    """Nodes of a plan that has run."""
    yield plan
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        inside = [plan.executedPlan()]
    elif kind.endswith("QueryStageExec"):
        inside = [plan.plan()]
    else:
        inside = [plan.children().apply(i) for i in range(plan.children().size())]
    for x in inside:
        yield from executed(x)


def test_overlaps_join_only_what_can_differ(spark):
    found = entry.queries()["overlap_false_match"](spark, SF)
    ((pairs_, apart),) = found.collect()
    joined = [x.metrics().apply("numOutputRows").value() for x in executed(found._jdf.queryExecution().executedPlan()) if x.nodeName().startswith("SortMergeJoin")]
    assert joined and apart <= sum(joined) < pairs_


@pytest.mark.parametrize("words", [[], ["a"], ["abab"], ["banana", "ananas", "xanany", "anan"], ["abcdxbcdy", "abcdy", "xbcd"], ["aaaaaaa", "thethethen", "then", "hethe"]])
def test_overlaps_are_counted_like_one_by_one(spark, words):
    def of(word, k):
        return {f"|{word}|"[i : i + k] for i in range(len(word) + 3 - k)}

    every = set().union(*(of(w, 5) for w in words))
    both = [(w, g) for w in words for g in every if g[:4] in of(w, 4) and g[1:] in of(w, 4)]
    found = measures.overlap_matches(spark.createDataFrame([(w,) for w in words], "word string"), 4).collect()
    assert [tuple(x) for x in found] == [(len(both), sum(g not in of(w, 5) for w, g in both))]
