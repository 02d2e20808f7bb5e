"""The root split of the relation against its SQL's rule."""

from levelrules.plans import rules
from levelrules.sources.profiles import Profile


def test_root_split_keeps_gains_that_show_as_zero(spark, monkeypatch):
    """An attribute with a gain between half a billionth and half a millionth gains, though it shows as 0.000000."""
    data = [(i, f"a{i % 2}", "same", "yes" if (i // 2) % 2 == 0 and not (i % 2 and i < 12) else "no", True) for i in range(20_000)]
    df = spark.createDataFrame(data, "tuple_id long, a string, b string, cls string, is_train boolean")
    profile = Profile("tiny", ("a", "b"), ("no", "yes"), lambda *_: df, "")
    monkeypatch.setattr(rules, "prepared", lambda *_: (profile, df, ["no", "yes"]))
    shown = {r["attr"]: r["gain"] for r in rules.attribute_profile(spark, "").collect()}
    assert shown == {"a": 0.0, "b": 0.0}
    assert [r["attr"] for r in rules.tree_root_split(spark, "").collect()] == ["a"]
