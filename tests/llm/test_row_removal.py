"""Removal goes by row: rows that share an id but not a text are decided apart, and rows without an id hide no copies."""

from winglattice.llm import exact_dedup, simhash_dedup

DOCS = "doc_id bigint, text string"


def left(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_exact_copies_by_row(spark):
    rows = [(1, "a"), (5, "a"), (5, "unique"), (7, "b"), (7, "b"), (None, "c  d"), (3, "cd"), (4, "c d")]
    kept = exact_dedup.drop_exact_copies(spark.createDataFrame(rows, DOCS))
    assert left(kept) == sorted([(1, "a"), (5, "unique"), (7, "b"), (None, "c  d")], key=repr)
    rows = [(None, "c  d"), (3, "cd"), (4, "c d"), (6, "e")]
    assert left(exact_dedup.drop_exact_copies(spark.createDataFrame(rows, DOCS))) == sorted([(None, "c  d"), (6, "e")], key=repr)


def test_simhash_copies_by_row(spark):
    rows = [(1, "one two three four"), (5, "One two three four"), (5, "an unlike text"), (None, "one two three four")]
    kept = simhash_dedup.drop_near_copies(spark.createDataFrame(rows, DOCS))
    assert left(kept) == sorted([rows[0], rows[2], rows[3]], key=repr)
