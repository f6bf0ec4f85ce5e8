from roadstate.llm import langid
from roadstate.llm.sampling import shares


def test_a_large_group_of_copies_leaves_every_language_learned(spark):
    plain = [(f"guten tag nummer {i}", "de") for i in range(40)] + [(f"good day number {i}", "en") for i in range(40)]
    copies = [(f"bonjour a tous {j}", "fr") for j in range(12) for _ in range(300)]
    df = spark.createDataFrame(plain + copies, "text string, lang string")
    model = langid.fit(df, bounds=langid.FitBounds(rows=30, steps=5))
    assert model.languages == ["de", "en", "fr"]


def test_shares():
    assert shares({"a": 1000, "b": 1000}, 100) == {"a": 50, "b": 50}
    got = shares({"a": 3, "b": 1000}, 100)
    assert got["a"] >= 3 and sum(got.values()) == 100
