import pytest

from obscura.llm import neardup

T = "one two three four five six seven"
LONG = " ".join(f"w{k}" for k in range(60))


@pytest.mark.parametrize("parts", [1, 3])
def test_rows_that_share_an_id_are_kept_by_their_own_text(spark, parts):
    rows = [(None, T), (4, T), (4, T), (4, "other words"), (4, "more words"), (None, "a b"), (None, "c d"), (None, "c d"), (7, LONG), (8, LONG + " tail"), (8, "again T"), (9, None), (9, ""), (None, " \n")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    kept = neardup.deduplicated(df)
    assert kept.columns == df.columns
    want = [(None, T), (4, "other words"), (4, "more words"), (None, "a b"), (None, "c d"), (7, LONG), (8, "again T"), (9, None), (9, ""), (None, " \n")]
    assert sorted(map(repr, map(tuple, kept.collect()))) == sorted(map(repr, want))
