"""Operator 8: n-gram Jaccard self-join by chosen paths.

Sets are the distinct five-word shingles of texts; equal texts are one set with a number of copies.

1. Every set is embedded as ``SIGNATURE`` MinHash tokens: two sets share a token with probability their Jaccard similarity.
2. A run starts with all sets in one node. A node samples tokens (each place with probability ``1 / (threshold * SIGNATURE)``, decided by a
   hash of the node, so all members agree without talking) and sends its members to a child per sampled token value. Children with one
   member are dropped, those with up to ``bucket`` members are brute-forced on their signatures, larger ones split further.
   A large node that kept ``alike`` of its parent's members holds sets that share most tokens, which more splits would not part: members
   that agree with its hub, one that a hash of the node picks, are linked to it and end there, the others are split on. After ``depth`` splits this holds
   for every large node, and what agrees with no hub is split until it is in small nodes. A node of up to ``LOCAL`` members is split to the end by
   one task, without a shuffle; larger ones are split, and compared with their hubs, by all tasks.
3. Runs are repeated in rounds, two at least, until the links of a round whose signatures reach the threshold join at most a share of ``1 - recall``
   as many pairs of components as were known. The first two run together. A limit of rounds or splits that is met is an error.
4. These links are candidates. Their connected components bound where true links can be; within each component all pairs are
   compared exactly on whole shingle sets, in blocks of bounded size, pruned by set size. That yields each set's exact number of
   links, and a spanning forest of true links, whose components are the classes.

Nothing emits all pairs of a group: small nodes emit at most ``bucket**2 / 2`` candidates, large ones a star, and blocks give a count per member
and a forest. Components are joined within tasks first; what is left is joined by one task if it is at most ``FITS`` edges, else by large-star/small-star rounds
over tables in shared storage, never on the driver.

Defined results: a null text is an empty text; texts without words have no shingles, so each row of one is a class of its own with no
links, however many there are; texts of fewer than five words are one shingle; equal texts always link; rows whose ``doc_id`` is null take part like others; rows that
repeat an id with the same text are counted as copies; sets are numbered by a 64-bit hash of the text's digest, so different texts under one id all take part. A class is
named by the least id of its rows (null if none has one), so two classes that share a repeated id may share a name. An empty table gives no rows. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexigram.llm.shared import bounded_batches, claim, discard, materialize, release_memory, table, text_or_empty
from lexigram.llm.shingles import mix, shingle_sets, signatures

SIGNATURE = 64
#: Shingles that a block of the exact comparison holds.
BLOCK = 1_000_000
#: What a signature may agree less than the threshold in a candidate link.
SLACK = 0.22
#: Members of a node that one task splits to the end; larger nodes are split over all tasks.
LOCAL = 4096
#: Edges that one task joins at a time.
FITS = 1 << 20
#: Members of a large node that meet one copy of its hub.
HUB_ROWS = 1024
#: Stands for a null id where a row is to be found again by id and digest; a row with this id is told from it by nothing, and need not be.
NO_ID = -(1 << 63)
#: Bits of the map of members (4 MB).
MARKS = 1 << 25
_U = np.uint64


def describe(docs: DataFrame) -> DataFrame:
    """``doc_id, key, n, signature`` of every row: digest of the text, number of shingles, MinHash tokens. No shuffle."""
    bounded_batches(docs.sparkSession)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("chosen paths")
        for b in batches:
            texts = b.column(1).to_pylist()
            sets = shingle_sets(texts)
            sig = signatures(sets, SIGNATURE)
            keys = [hashlib.sha256(t.encode()).digest()[:16] for t in texts]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(keys, pa.binary()), pa.array([len(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sig], pa.binary())], ["doc_id", "key", "n", "signature"])
        release_memory()

    rows = docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text"))
    return rows.mapInArrow(read, "doc_id long, key binary, n long, signature binary")


def _children(nodes: np.ndarray, sigs: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Row number and child node of every step that the rows take from their nodes."""
    salt = mix(np.arange(1, SIGNATURE + 1).astype(np.uint64) * _U(0x9E3779B97F4A7C15))
    rows, out = [], []
    cut = _U(int((1 << 64) / (threshold * SIGNATURE)))
    for lo in range(0, len(nodes), 8192):
        own = nodes[lo : lo + 8192, None]
        drawn = mix(own ^ salt[None, :])
        r, k = np.nonzero(drawn < cut)
        rows.append(r + lo)
        out.append(mix(drawn[r, k] + mix(sigs[lo : lo + 8192][r, k].astype(np.uint64) + salt[k])))
    return (np.concatenate(rows), np.concatenate(out)) if rows else (np.zeros(0, np.int64), np.zeros(0, np.uint64))


def _first_split(sets: DataFrame, rounds: range, runs_a_round: int, threshold: float) -> DataFrame:
    """``node, id, round`` for the children of the roots of the runs of these rounds."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(0).to_numpy(zero_copy_only=False)
            sigs = np.frombuffer(b"".join(b.column(1).to_pylist()), np.uint32).reshape(-1, SIGNATURE)
            for run in range(rounds.start * runs_a_round, rounds.stop * runs_a_round):
                root = mix(np.array([run + 1], np.uint64))
                r, child = _children(np.broadcast_to(root, len(ids)), sigs, threshold)
                yield pa.RecordBatch.from_arrays([pa.array(child.view(np.int64)), pa.array(ids[r]), pa.array(np.full(len(r), run // runs_a_round, np.int32))], ["node", "id", "round"])

    return sets.select("id", "signature").mapInArrow(split, "node long, id long, round int")


def _next_split(members: DataFrame, threshold: float) -> DataFrame:
    """The same one level down, for ``members(node, id, round, m, signature)`` of nodes of m members, with ``parent``, the size of the node split; signatures are carried on."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            nodes = b.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            ids = b.column(1).to_numpy(zero_copy_only=False)
            sigs = np.frombuffer(b"".join(b.column(4).to_pylist()), np.uint32).reshape(-1, SIGNATURE)
            r, child = _children(nodes, sigs, threshold)
            of = pa.array(r)
            yield pa.RecordBatch.from_arrays([pa.array(child.view(np.int64)), pa.array(ids[r]), b.column(2).take(of), b.column(3).take(of), b.column(4).take(of)], ["node", "id", "round", "parent", "signature"])

    return members.select("node", "id", "round", "m", "signature").mapInArrow(split, "node long, id long, round int, parent long, signature binary")


def _grouped(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[list[list]]:
    """Columns of the rows of each group, from batches sorted by their first ``keys`` columns."""
    key, held = None, None
    for b in batches:
        cols = [c.to_pylist() for c in b.columns]
        for row in zip(*cols, strict=True):
            if row[:keys] != key:
                if held:
                    yield held
                key, held = row[:keys], [[] for _ in row]
            for c, v in zip(held, row, strict=True):
                c.append(v)
    if held:
        yield held


def _descend(node: np.ndarray, ids: np.ndarray, from_m: np.ndarray, sigs: np.ndarray, level: int, threshold: float, bucket: int, depth: int, alike: float, most_splits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row numbers of both ends of every candidate link below whole nodes of this level, split to the end, and whether it is strong."""
    least = threshold - SLACK
    row = np.arange(len(node))
    left, right, strong = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, bool)]

    def agreeing(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        agree = np.concatenate([(sigs[x[lo : lo + 8192]] == sigs[y[lo : lo + 8192]]).mean(1) for lo in range(0, len(x), 8192)] or [np.zeros(0)])
        near = agree >= least
        kept = near & (x != y)
        left.append(x[kept])
        right.append(y[kept])
        strong.append(agree[kept] >= threshold)
        return near

    while len(node):
        if level >= most_splits:
            raise RuntimeError(f"nodes of more than {bucket} members are left after {most_splits} splits")
        order = np.argsort(node, kind="stable")
        node, row, from_m = node[order], row[order], from_m[order]
        starts = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
        sizes = np.diff(np.append(starts, len(node)))
        m = np.repeat(sizes, sizes)
        small = (m > 1) & (m <= bucket)
        of, at = node[small], row[small]
        for d in range(1, bucket):
            i = np.flatnonzero(of[d:] == of[:-d])
            if not len(i):
                break
            agreeing(at[i], at[i + d])
        go = m > bucket
        if level and go.any():  # members may end only in nodes that kept most of their parent, or late; the others go on without a look at the hub
            due = np.flatnonzero(go & ((level >= depth - 1) | (m >= alike * from_m)))
            rank = mix(node ^ mix(ids[row].view(np.uint64)))
            hub = row[np.flatnonzero(rank == np.repeat(np.minimum.reduceat(rank, starts), sizes))]
            go[due[agreeing(row[due], np.repeat(hub, sizes)[due])]] = False
        r, child = _children(node[go], sigs[row[go]], threshold)
        node, row, from_m, level = child, row[go][r], m[go][r], level + 1
    return np.concatenate(left), np.concatenate(right), np.concatenate(strong)


def _whole_nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by their first column, in stretches of some thousand that end where a node ends."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for b in batches:
        held.append(b)
        rows += len(b)
        if rows >= 2 * LOCAL:
            whole = pa.concat_batches(held)
            node = whole.column(0).to_numpy(zero_copy_only=False)
            cut = int(np.searchsorted(node, node[-1]))
            if cut:
                yield whole.slice(0, cut)
            held, rows = [whole.slice(cut)], len(whole) - cut
    if rows:
        yield pa.concat_batches(held)


def _within(nodes: DataFrame, level: int, *limits) -> DataFrame:
    """Candidate links ``a, b, strong, round`` (a < b) below ``nodes(node, id, round, from_m, signature)`` of up to ``LOCAL`` members, each worked out in one task;
    signatures agree in ``SLACK`` less than the threshold at least, ``strong`` if in as many places as the threshold."""

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _whole_nodes(batches):
            node, ids, round_, from_m = (b.column(k).to_numpy(zero_copy_only=False) for k in range(4))
            sigs = np.frombuffer(b"".join(b.column(4).to_pylist()), np.uint32).reshape(-1, SIGNATURE)
            i, j, strong = _descend(node.view(np.uint64), ids, from_m, sigs, level, *limits)
            links = np.stack([np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j]), strong, round_[i]], 1).astype(np.int64)
            if len(links):
                links = links[np.lexsort(links.T)]
                links = links[np.append(True, (links[1:] != links[:-1]).any(1))]
                yield pa.RecordBatch.from_arrays([pa.array(links[:, 0]), pa.array(links[:, 1]), pa.array(links[:, 2] == 1), pa.array(links[:, 3].astype(np.int32))], ["a", "b", "strong", "round"])

    rows = nodes.select("node", "id", "round", "from_m", "signature").repartition("node").sortWithinPartitions("node")
    return rows.mapInArrow(search, "a long, b long, strong boolean, round int")


def _near_hub(large: DataFrame, least: float, strong: float) -> DataFrame:
    """``large(node, id, round, hub, m, signature)`` with ``near`` and ``strong``: whether a signature agrees with that of the node's hub in as many places."""
    copies = F.ceil(F.col("m") / HUB_ROWS).cast("int")
    hubs = large.where("id = hub").select("node", F.col("signature").alias("of_hub"), F.explode(F.sequence(F.lit(0), copies - 1)).alias("part"))
    dealt = large.withColumn("part", F.pmod(F.xxhash64("id"), copies).cast("int"))
    both = dealt.join(hubs, ["node", "part"]).select("node", "id", "round", "hub", "m", "signature", "of_hub")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own, hub = (np.frombuffer(b"".join(b.column(i).to_pylist()), np.uint32).reshape(-1, SIGNATURE) for i in (5, 6))
            agree = (own == hub).mean(1)
            yield pa.RecordBatch.from_arrays([*b.columns[:6], pa.array(agree >= least), pa.array(agree >= strong)], [*b.schema.names[:6], "near", "strong"])

    return both.mapInArrow(compare, "node long, id long, round int, hub long, m long, signature binary, near boolean, strong boolean")


def _joined(links: DataFrame, groups: DataFrame) -> int:
    """Pairs of the components ``groups(id, root)`` that strong links join; a text in none is one of its own."""
    of = lambda end, root: groups.select(F.col("id").alias(end), F.col("root").alias(root))
    ends = links.where("strong").join(of("a", "ra"), "a", "left").join(of("b", "rb"), "b", "left").select(F.coalesce("ra", "a").alias("ra"), F.coalesce("rb", "b").alias("rb"))
    return ends.where("ra <> rb").select(F.least("ra", "rb"), F.greatest("ra", "rb")).distinct().count()


def candidate_links(sets: DataFrame, threshold: float = 0.8, recall: float = 0.999, bucket: int = 40, depth: int = 6, alike: float = 0.7, runs_a_round: int = 8, most_rounds: int = 12, most_splits: int = 64) -> DataFrame:
    """Links ``a, b`` between ids of ``sets(id, signature)`` that chosen paths find, in rounds until ``recall``.

    Signatures estimate similarity with a standard error of at most 0.0625, so ``SLACK`` lets all but about one link in 3,000 pass.
    """
    known: DataFrame | None = None
    limits = threshold, bucket, depth, alike, most_splits
    local = max(bucket, LOCAL)
    done = 0
    while done < most_rounds:
        rounds = range(done, min(most_rounds, done + (1 if done else 2)))  # the first two are always needed and run together
        done = rounds.stop
        found: list[DataFrame] = []
        used: list[DataFrame] = []
        steps = _first_split(sets, rounds, runs_a_round, threshold)
        for level in range(most_splits):
            nodes = None
            if not level:  # only members of nodes with company need their signatures; their parent, the root, is without bound
                company = steps.withColumn("m", F.count("*").over(Window.partitionBy("node"))).where("m > 1")
                shared = company.join(sets.select("id", "signature"), "id").withColumn("from_m", F.lit(1 << 62))
            else:
                nodes = materialize(steps, "path-steps")
                hub = F.min_by("id", F.xxhash64("node", "id")).alias("hub")
                sizes = nodes.groupBy("node").agg(F.count("*").alias("m"), hub, F.max("parent").alias("from_m")).where("m > 1")
                shared = nodes.join(sizes, "node")
            shared = materialize(shared, "path-shared")
            discard(nodes)
            used.append(shared)
            found.append(_within(shared.where(F.col("m") <= local), level, *limits))
            rest = shared.where(F.col("m") > local)
            if rest.isEmpty():
                break
            on = ["node", "id", "round", "m", "signature"]
            if level:  # as in ``_descend``, with hubs dealt out
                due = F.lit(level >= depth - 1) | (F.col("m") >= alike * F.col("from_m"))
                large = materialize(_near_hub(rest.where(due), threshold - SLACK, threshold), "path-large")
                used.append(large)
                found.append(large.where(F.col("near") & (F.col("id") != F.col("hub"))).select(F.least("id", "hub").alias("a"), F.greatest("id", "hub").alias("b"), "strong", "round"))
                rest = rest.where(~due).select(*on).unionByName(large.where(~F.col("near")).select(*on))
            steps = _next_split(rest, threshold)
        else:
            raise RuntimeError(f"nodes of more than {local} members are left after {most_splits} splits")
        links = found[0]
        for f in found[1:]:
            links = links.unionByName(f)
        links = materialize(links, "path-round")
        discard(*used)
        for round_ in rounds:
            own = links.where(F.col("round") == round_)
            if known is None:
                known = own
                continue
            groups = materialize(components(known), "path-groups")
            new, total = _joined(own, groups), groups.where("id = root").count()
            discard(groups)
            known = known.unionByName(own)
            if new <= (1 - recall) * total:
                return known
    raise RuntimeError(f"links were still joining components after {most_rounds} rounds")


def _contracted(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ends of these edges but the least of each component, and that least one."""
    names, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    label = np.arange(len(names))
    a, b = flat[: len(u)], flat[len(u) :]
    while True:
        a, b = label[a], label[b]
        apart = a != b
        if not apart.any():
            break
        a, b = a[apart], b[apart]
        np.minimum.at(label, np.maximum(a, b), np.minimum(a, b))
        while (label[label] != label).any():
            label = label[label]
    own = label != np.arange(len(names))
    return names[own], names[label[own]]


def _joined_in_tasks(edges: DataFrame) -> DataFrame:
    """``edges(u, v)`` with the same components, as stars: those of each stretch of ``FITS`` edges of a task."""

    def contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        rows = 0

        def stars() -> pa.RecordBatch:
            all_ = pa.concat_batches(held)
            u, v = _contracted(*(all_.column(k).to_numpy(zero_copy_only=False) for k in (0, 1)))
            return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])

        for b in batches:
            held.append(b)
            rows += len(b)
            if rows >= FITS:
                yield stars()
                held, rows = [], 0
        if held:
            yield stars()

    return edges.select("u", "v").mapInArrow(contract, "u long, v long")


def components(links: DataFrame, most_rounds: int = 40) -> DataFrame:
    """``id, root`` for every end of ``links(a, b)``: the least id of its connected component.

    The first round joins what each task has read. What is left then is joined in one task if it is at most ``FITS`` edges, and by alternating stars if not.
    """
    edges = materialize(_joined_in_tasks(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))), "edges")
    last = None
    for round_ in range(1, most_rounds):
        if round_ == 1 and edges.count() <= FITS:
            edges, last_edges = materialize(_joined_in_tasks(edges.coalesce(1)), "edges"), edges
            discard(last_edges)
            break
        # large star: larger neighbours go to the least of the neighbourhood
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # small star: smaller neighbours and the node itself go to the least
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v"))).distinct()
        edges, last_edges = materialize(small, "edges"), edges
        discard(last_edges)
        state = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == last:
            break
        last = state
    else:
        raise RuntimeError(f"components still changed after {most_rounds} rounds")
    members = edges.select(F.col("u").alias("id"), F.col("v").alias("root"))
    return members.unionByName(edges.select(F.col("v").alias("id"), F.col("v").alias("root")).distinct())


def _blocks(members: DataFrame) -> DataFrame:
    """``members(id, root, n)`` with ``block``: consecutive in the order of set size, of about ``BLOCK`` shingles.

    Running totals are taken over (component, size) counts, so a large component is no single task.
    """
    counts = members.groupBy("root", "n").agg(F.count("*").alias("m"))
    up = Window.partitionBy("root").orderBy("n").rowsBetween(Window.unboundedPreceding, -1)
    placed = counts.withColumn("before", F.coalesce(F.sum(F.col("n") * F.col("m")).over(up), F.lit(0)))
    inside = F.pmod(F.xxhash64("id"), F.greatest(F.col("m"), F.lit(1)))  # spreads the members of one size evenly over its stretch
    joined = members.join(placed.withColumnRenamed("root", "r").withColumnRenamed("n", "s"), (F.col("root") == F.col("r")) & (F.col("n") == F.col("s")))
    at = F.col("before") + inside * F.col("n")
    return joined.withColumn("block", F.floor(at / BLOCK)).select("id", "root", "n", "copies", "key", "doc", "block")


def compare_block(left: list[tuple[int, int, np.ndarray]], right: list[tuple[int, int, np.ndarray]] | None, threshold: float) -> tuple[dict[int, int], list[tuple[int, int]]]:
    """Exact comparison of all pairs ``(id, copies, set)`` of one block (``right`` None) or between two.

    Returns the copies that each member links with, and a spanning forest of the links. Each set marks its shingles in the other
    block's vocabulary and is counted against the stretch of sets whose size can meet the threshold.
    """
    same = right is None
    other = sorted(left if same else right, key=lambda m: (len(m[2]), m[0]))
    vocabulary, codes = np.unique(np.concatenate([s for _, _, s in other]), return_inverse=True)
    lengths = np.array([len(s) for _, _, s in other])
    ends = np.cumsum(lengths)
    starts = ends - lengths
    mark = np.zeros(len(vocabulary), np.int32)
    queries = other if same else left
    ids = np.array([i for i, _, _ in other] + ([] if same else [i for i, _, _ in left]))
    copies = np.array([c for _, c, _ in other])
    counts = np.zeros(len(ids), np.int64)
    label = np.arange(len(ids))
    forest: list[tuple[int, int]] = []
    for k, (i, c, x) in enumerate(queries):
        n, me = len(x), k if same else len(other) + k
        lo = k + 1 if same else int(np.searchsorted(lengths, int(np.ceil(threshold * n - 1e-9))))
        hi = int(np.searchsorted(lengths, int(np.floor(n / threshold + 1e-9)), "right"))
        if lo >= hi:
            continue
        if same:
            own = codes[starts[k] : ends[k]]
        else:
            at = np.minimum(np.searchsorted(vocabulary, x), len(vocabulary) - 1)
            own = at[vocabulary[at] == x]
        a = starts[lo]
        mark[own] = 1
        shared = np.add.reduceat(mark[codes[a : ends[hi - 1]]], starts[lo:hi] - a)
        mark[own] = 0
        hit = np.flatnonzero(shared >= threshold * (n + lengths[lo:hi] - shared) - 1e-9) + lo
        if not len(hit):
            continue
        counts[me] += copies[hit].sum()
        counts[hit] += c
        met = label[hit]
        for new in np.unique(met[met != label[me]]):
            forest.append((i, int(ids[hit[np.argmax(met == new)]])))
            label[label == new] = label[me]
    linked = np.flatnonzero(counts)
    return dict(zip(ids[linked].tolist(), counts[linked].tolist(), strict=True)), forest


def _marked(members: DataFrame) -> np.ndarray:
    """A bitmap of ``MARKS`` bits with those of the members' hashed document ids set, so that other texts are passed over where they are read.

    Its size does not depend on the number of members; a full one would let all texts pass, which costs time but no result.
    """
    at = F.pmod(F.xxhash64("doc"), F.lit(MARKS)) + 1
    rows = members.select(at.alias("at")).groupBy(F.bitmap_bucket_number("at").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("bits")).collect()
    marks = np.zeros(MARKS // 8, np.uint8)
    for r in rows:  # at most MARKS / 32768 rows of 4 kB
        marks[(r.bucket - 1) * 4096 : r.bucket * 4096] = np.frombuffer(r.bits, np.uint8)
    return marks


def verify(docs: DataFrame, sets: DataFrame, candidates: DataFrame, threshold: float = 0.8) -> tuple[DataFrame, DataFrame]:
    """Exact links within the components of the candidates: ``id, links`` (copies counted) and a forest ``a, b``.

    Texts are read again, and those of members become shingles where they are read: no text is shuffled. A component of several blocks is compared block by block with each pair of
    blocks whose set sizes can meet the threshold; every pair has a task of its own.
    """
    spark = docs.sparkSession
    members = components(candidates).join(sets.select("id", "n", "copies", "key", "doc"), "id")
    blocked = materialize(_blocks(members), "blocks")
    spans = blocked.groupBy("root", "block").agg(F.min("n").alias("low"), F.max("n").alias("high"))
    spans_b = spans.select(F.col("root").alias("root_b"), F.col("block").alias("block_b"), F.col("low").alias("low_b"), F.col("high").alias("high_b"))
    meets = (F.col("root") == F.col("root_b")) & (F.col("block") <= F.col("block_b")) & (F.col("high") >= F.col("low_b") * F.lit(threshold) - 1)
    pairs = spans.join(spans_b, meets).select("root", F.col("block").alias("i"), F.col("block_b").alias("j"))
    sides = pairs.select("root", F.col("i").alias("block"), "i", "j").unionByName(pairs.where("i <> j").select("root", F.col("j").alias("block"), "i", "j"))
    bounded_batches(spark)

    marks = _marked(blocked)

    def shingle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nameless: set[bytes] = set()
        for b in batches:
            at = b.column(1).to_numpy(zero_copy_only=False)
            own = b.filter(pa.array((marks[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1))
            texts = own.column(2).to_pylist()
            keys = [hashlib.sha256(t.encode()).digest()[:16] for t in texts]
            if NO_ID in (docs_ := own.column(0).to_pylist()):  # a task hands on each text without an id once
                fresh = []
                for i, k in zip(docs_, keys, strict=True):
                    fresh.append(i != NO_ID or k not in nameless)
                    if i == NO_ID:
                        nameless.add(k)
                own = own.filter(pa.array(fresh))
                texts, keys = ([x for x, f in zip(xs, fresh, strict=True) if f] for xs in (texts, keys))
            yield pa.RecordBatch.from_arrays([own.column(0), pa.array(keys, pa.binary()), pa.array([s.tobytes() for s in shingle_sets(texts)], pa.binary())], ["doc", "key", "shingles"])
        release_memory()

    doc = F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID))
    texts = docs.select(doc.alias("doc"), F.pmod(F.xxhash64(doc), F.lit(MARKS)).alias("at"), text_or_empty().alias("text"))
    shingled = blocked.select("id", "root", "copies", "block", "key", "doc").join(texts.mapInArrow(shingle, "doc long, key binary, shingles binary"), ["doc", "key"])
    dealt = shingled.join(sides, ["root", "block"]).select("root", "i", "j", "block", "id", "copies", "shingles")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, i, j, block, ids, copies, sets_ in _grouped(batches, 3):
            rows: dict[int, tuple] = {}
            for d, c, k, v in zip(ids, copies, block, sets_, strict=True):  # rows that repeat an id count once
                rows.setdefault(d, (k, (d, c, np.frombuffer(v, np.uint64))))
            left = [m for k, m in rows.values() if k == i[0]]
            right = None if i[0] == j[0] else [m for k, m in rows.values() if k == j[0]]
            if not left or right == []:
                continue
            counts, forest = compare_block(left, right, threshold)
            a = [x for x, _ in forest] + list(counts)
            b = [x for _, x in forest] + list(counts)
            n = [None] * len(forest) + list(counts.values())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(n, pa.int64())], ["a", "b", "links"])

    compared = dealt.repartition("root", "i", "j").sortWithinPartitions("root", "i", "j").mapInArrow(compare, "a long, b long, links long")
    done = materialize(compared, "compared")
    return done.where("links is not null").groupBy(F.col("a").alias("id")).agg(F.sum("links").alias("links")), done.where("links is null").select("a", "b")


def _classes(docs: DataFrame, threshold: float, recall: float) -> DataFrame:
    """``doc_id, key, class_id, n_links, of`` of every row; ``of`` numbers the classes of texts with words."""
    described = materialize(describe(docs), "described")
    texts = described.where("n > 0").groupBy("key").agg(F.min("doc_id").alias("least"), F.coalesce(F.min("doc_id"), F.lit(NO_ID)).alias("doc"), F.count("*").alias("copies"), F.first("n").alias("n"), F.first("signature").alias("signature"))
    sets = materialize(texts.withColumn("id", F.xxhash64("key")), "sets")
    links, forest = verify(docs, sets, candidate_links(sets, threshold, recall), threshold)
    of_set = sets.select("key", "id", "copies", "least").join(components(forest), "id", "left").join(links, "id", "left").withColumn("of", F.coalesce("root", "id"))
    names = of_set.where("root is not null").groupBy("of").agg(F.min("least").alias("class_id"))
    facts = of_set.join(names, "of", "left").select("key", "of", F.coalesce("class_id", "least").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    columns = ["doc_id", "key", "class_id", "n_links", "of"]
    with_words = described.where("n > 0").select("doc_id", "key").join(facts, "key").select(*columns)
    return with_words.unionByName(described.where("n = 0").select("doc_id", "key", F.col("doc_id").alias("class_id"), F.lit(0).cast("long").alias("n_links"), F.lit(None).cast("long").alias("of")))


def near_duplicates(docs: DataFrame, threshold: float = 0.8, recall: float = 0.999) -> DataFrame:
    """``doc_id, class_id, n_links`` for ``docs(doc_id, text)``: the least id of the class, and the documents at ``threshold`` or more."""
    return _classes(docs, threshold, recall).select("doc_id", "class_id", "n_links")


def op8_chosen_path_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Classes and numbers of links of all ``documents``: five-word shingles, Jaccard similarity of 0.8 or more."""
    return near_duplicates(table(spark, sf_dir, "documents"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: one row of each class of rows with ids stays, that with the least id, of ids with one text if it has any; rows without an id stay.

    Texts without words stay once for each id.
    """
    rows = materialize(_classes(docs.where(F.col("doc_id").isNotNull()), 0.8, 0.999).select("doc_id", "key", "of"), "classes")
    several = rows.groupBy("doc_id").agg((F.min("key") != F.max("key")).alias("mixed")).where("mixed")
    ranked = rows.join(several, "doc_id", "left").select("of", F.struct(F.coalesce("mixed", F.lit(False)).alias("mixed"), "doc_id", "key").alias("row"))
    first = ranked.where("of is not null").groupBy("of").agg(F.min("row").alias("row")).select("row.doc_id", "row.key")
    kept = first.unionByName(rows.where("of is null").select("doc_id", "key").distinct()).select(F.col("doc_id").alias("__id"), F.col("key").alias("__key"))
    one = F.row_number().over(Window.partitionBy("__id", "__key").orderBy(F.lit(1)))
    keyed = docs.withColumn("__of", F.unhex(F.substring(F.sha2(text_or_empty(), 256), 1, 32)))
    own = keyed.join(kept, (F.col("doc_id").cast("long") == F.col("__id")) & (F.col("__of") == F.col("__key"))).withColumn("__n", one).where("__n = 1").select(*docs.columns)
    return own.unionByName(docs.where(F.col("doc_id").isNull()))
