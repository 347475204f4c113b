"""Schemas of the artefacts, as DDL."""

LEXICON = "ord long, word string, n_bytes long, byte_off long, occ long, first_doc long, first_pos int"
