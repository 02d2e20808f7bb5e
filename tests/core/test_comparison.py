"""The comparison of the models: one relation, equal tuples tested once, the counts of every tuple."""

import random

import pytest
from pyspark.sql import functions as F

from levelrules.operators import classify, mining, terms, tree
from levelrules.plans import rules
from levelrules.sources.profiles import PROFILES, Profile

NAMES = ("a", "b", "c")


@pytest.fixture(scope="module")
def repeated(spark):
    """1,200 rows of few different ones, some with missing values, whose classes the attributes do not quite tell."""
    rng = random.Random(11)
    drawn = [(rng.choice(["x", "y", "z", None]), rng.choice(["p", "q"]), rng.choice(["k", "l", "m"])) for _ in range(1_200)]
    noisy = lambda a, b: "yes" if (a == "x") != (b == "p") and rng.random() < 0.9 else "no"
    return spark.createDataFrame([(i, *r, noisy(*r[:2]), i % 3 > 0) for i, r in enumerate(drawn)], "tuple_id long, a string, b string, c string, cls string, is_train boolean")


def test_comparison_counts_every_tuple_and_tests_equal_ones_once(spark, repeated, monkeypatch):
    made, seen, score = [], [], classify.score
    profile = Profile("order", NAMES, ("no", "yes"), lambda *_: made.append(1) or repeated, "")
    monkeypatch.setattr(rules, "ORDER", profile)
    monkeypatch.setitem(rules.PROFILES, "order", profile)
    monkeypatch.setattr(rules, "listing", lambda *_: ("of the comparison",))
    with monkeypatch.context() as patch:
        patch.setattr(classify, "score", lambda tuples, *a, **k: seen.append(tuples.count()) or score(tuples, *a, **k))
        got = {r["model"]: (r["tuples"], r["errors"]) for r in rules.model_comparison(spark, "").collect()}
    assert made == [1]  # one relation for the rules and the trees
    assert len(seen) == 1 and seen[0] <= 4 * 2 * 3 * 2  # distinct tuples of the two classes

    rows = terms.ordinals(repeated, ["no", "yes"])
    train, held = rows.filter("is_train"), rows.filter("not is_train")
    wrong = lambda df: df.filter("pred <> cls").count()
    found = mining.mine(repeated.filter("is_train"), list(NAMES), ["no", "yes"], rules.MAJORITY)
    tuples = terms.tokenise(held, found.dictionary, list(NAMES))
    full = tree.grow(train, list(NAMES), 2)
    want = {
        "majority": held.filter("cls <> 0").count(),
        "rules": wrong(classify.score(tuples, found.rules, 0)),
        "rules_and_weak": wrong(classify.score(tuples, found.rules, 0, found.weak)),
        "tree_unpruned": wrong(tree.predict(held, full, list(NAMES))),
        "tree_pruned": wrong(tree.predict(held, tree.prune(full), list(NAMES))),
    }
    assert got == {model: (400, errors) for model, errors in want.items()}
    assert 0 < want["rules"] < want["majority"] and want["rules_and_weak"] != want["rules"]
    rules.forget()


def test_merged_rows_grow_the_same_tree(spark, repeated):
    train = terms.ordinals(repeated.filter("is_train"), ["no", "yes"])
    plain, merged = (sorted(tree.grow(train, list(NAMES), 2, merge=m).collect(), key=lambda r: r["node"]) for m in (False, True))
    assert plain == merged and len(plain) > 3


def test_errors_of_nothing(spark):
    none = spark.createDataFrame([], "cls int, weight long")
    assert tuple(classify.errors(none, F.lit(0)).first()) == (0, 0)


def test_order_class_tells_three_types(spark, tmp_path):
    """An order is Multiple from three types on, whatever their order, repeats and nulls; its first line is the least."""
    types = ["t5", "t1", "t3", "t9", None]
    held = {1: [0, 1, 0, 1], 2: [1, 2, 3], 3: [4, 0, 1, 4], 4: [4, 4], 5: [3, 0, 3, 1, 1], 6: [2]}
    want = {o: "Multiple" if len({types[p] for p in parts} - {None}) >= 3 else "Single" for o, parts in held.items()}
    tables = {
        "region": ([(1, "r")], "r_regionkey long, r_name string"),
        "nation": ([(1, "n", 1)], "n_nationkey long, n_name string, n_regionkey long"),
        "customer": ([(1, 1, "s")], "c_custkey long, c_nationkey long, c_mktsegment string"),
        "part": ([(p, t, f"b{p}", p, "adj noun") for p, t in enumerate(types)], "p_partkey long, p_type string, p_brand string, p_size int, p_name string"),
        "orders": ([(o, 1, "O", "1", "1995-01-01") for o in held], "o_orderkey long, o_custkey long, o_orderstatus string, o_orderpriority string, o_orderdate string"),
        "lineitem": ([(o, 7 - i // 2, p, 1, 1.0, "R", "O") for o, parts in held.items() for i, p in enumerate(parts)], "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_extendedprice double, l_returnflag string, l_linestatus string"),
    }
    for name, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).write.parquet(str(tmp_path / f"{name}.parquet"))
    got = {r["tuple_id"]: r for r in PROFILES["order"].build(spark, str(tmp_path)).collect()}
    assert {o: r["cls"] for o, r in got.items()} == want
    first = {o: min((7 - i // 2, p) for i, p in enumerate(parts))[1] for o, parts in held.items()}
    assert {o: r["first_brand"] for o, r in got.items()} == {o: f"b{p}" for o, p in first.items()}
    assert {o: r["n_lines"] for o, r in got.items()} == {o: str(len(parts)) for o, parts in held.items()}
