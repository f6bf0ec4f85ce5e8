import pytest

from roadstate.llm import nearcopies, simhash


@pytest.mark.parametrize("keep", [simhash.keep_first, nearcopies.keep_first])
def test_null_and_repeated_ids_keep_one_row_a_group(spark, keep):
    rows = [
        (None, "a text of its own that no other row has", 1), (None, "one two three four five six seven", 2), (4, "one two three four five six seven", 3),
        (5, "same row twice under one id", 4), (5, "same row twice under one id", 4), (5, "another group altogether here", 5), (2, "another group altogether here", 6),
    ]
    got = keep(spark.createDataFrame(rows, "doc_id long, text string, n int").repartition(3)).collect()
    assert sorted(x["n"] for x in got) == [1, 3, 4, 6] and len(got[0]) == 3


def test_links_of_a_null_id_end(spark, monkeypatch):
    fp = {"a": 0, "b": 1, "c": 1 << 40}
    monkeypatch.setattr(simhash, "fingerprints", lambda df, *_: df.selectExpr("doc_id as id", "fp"))
    rows = [(None, fp["a"]), (9, fp["b"]), (None, fp["c"] | 255)]
    got = simhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, fp long")).collect()
    assert sorted((x["fingerprint"], x["component_id"]) for x in got) == [("0" * 16, 9), ("0" * 15 + "1", 9), ("000001" + "0" * 8 + "ff", None)]
