"""Bit rows against plain loops, and the queries that rest on them."""

import random

import pytest

from levelrules.operators import baselines, blocks, classify, mining, terms
from levelrules.plans import rules, surface
from levelrules.sources.profiles import Profile


@pytest.fixture(scope="module")
def drawn():
    """Rows (tuple_id, tokens, cls, weight), some without tokens, and patterns of one to four tokens, some held by nobody."""
    rng = random.Random(7)
    rows = [(i, sorted(rng.sample(range(30), rng.choice([0, 1, 5, 9]))), rng.randrange(3), rng.choice([1, 1, 2, 5, 70, 1025])) for i in range(400)]
    patterns = [sorted(rng.sample(range(34), k)) for k in (1, 2, 2, 3, 3, 3, 4) for _ in range(20)]
    rng.shuffle(patterns)
    return rows, patterns


SCHEMA = "tuple_id long, tokens array<int>, cls int, weight long"


@pytest.mark.parametrize("rows_in_block", [64, 1 << 15])
def test_counts_equal_plain_loop(spark, drawn, monkeypatch, rows_in_block):
    rows, patterns = drawn
    distinct = [list(p) for p in {tuple(p) for p in patterns}]
    monkeypatch.setattr(blocks.Patterns, "rows", lambda self: rows_in_block)
    got = {tuple(r["pattern"]): (r["n_0"], r["n_1"], r["n_2"]) for r in blocks.count(spark.createDataFrame(rows, SCHEMA).repartition(3), distinct, 3).collect()}
    want = {tuple(p): tuple(sum(w for _, t, c, w in rows if c == cls and set(p) <= set(t)) for cls in range(3)) for p in distinct}
    assert got == {p: n for p, n in want.items() if any(n)}


def test_first_and_summed_equal_plain_loop(spark, drawn):
    rows, patterns = drawn
    df = spark.createDataFrame(rows, SCHEMA).repartition(3)
    held = {i: [j for j, p in enumerate(patterns) if set(p) <= set(t)] for i, t, _, _ in rows}
    assert {r["tuple_id"]: r["place"] for r in blocks.first(df, patterns).collect()} == {i: min(h) for i, h in held.items() if h}
    labels, weights = [j % 3 for j in range(len(patterns))], [1 + j / 7 for j in range(len(patterns))]
    got = {r["tuple_id"]: (r["v_0"], r["v_1"], r["v_2"]) for r in blocks.summed(df, patterns, labels, weights, 3).collect()}
    assert set(got) == {i for i, h in held.items() if h}
    for i, v in got.items():
        assert v == pytest.approx([sum(weights[j] for j in held[i] if labels[j] == c) for c in range(3)])


def test_no_rows_and_no_patterns(spark):
    none = spark.createDataFrame([], SCHEMA)
    one = spark.createDataFrame([(1, [3], 0, 1), (2, [], 1, 1)], SCHEMA)
    assert blocks.count(none, [[1]], 2).count() == 0 and blocks.count(one, [[1]], 2).count() == 0 and blocks.count(one, [], 2).count() == 0
    assert blocks.first(one, []).count() == 0 and blocks.summed(one, [[9]], [0], [1.0], 2).count() == 0


@pytest.mark.parametrize("policy", ["confidence", "max_support", "vote"])
def test_scores_by_blocks_equal_scores_by_join(spark, drawn, monkeypatch, policy):
    rows, patterns = drawn
    rng = random.Random(3)
    table = spark.createDataFrame([(list(p), rng.choice([0.8, 0.9, 1.0]), rng.randrange(1, 5), rng.randrange(2)) for p in {tuple(p) for p in patterns}], "pattern array<int>, conf double, supp long, label int")
    df = spark.createDataFrame([*rows, (3, [1, 2, 5], 0, 1)], SCHEMA)  # an id that repeats
    order = lambda out: sorted(out.collect(), key=lambda r: (r["tuple_id"], str(r)))
    by_blocks = order(classify.score(df, table, 0, policy=policy))
    monkeypatch.setattr(classify, "BROADCAST_RULES", 0)
    assert by_blocks == order(classify.score(df, table, 0, policy=policy))


def test_default_counting_makes_no_row_per_tuple_and_pattern(spark, monkeypatch):
    """The level loop and the scores of the queries go by bit rows as long as their patterns travel."""
    for name in ("count_pairs", "count_anchored", "first_frontier"):
        monkeypatch.setattr(mining, name, lambda *a: pytest.fail("counted by exploded tuples"))
    monkeypatch.setattr(classify, "matches", lambda *a: pytest.fail("scored by exploded tuples"))
    data = [(i, f"a{i % 2}", f"b{i % 3}", f"c{i % 4}", "yes" if i % 6 == 0 or i % 4 == 3 else "no") for i in range(240)]
    df = spark.createDataFrame(data, "tuple_id long, a string, b string, c string, cls string")
    found = mining.mine(df, list("abc"), ["no", "yes"], mining.Options(min_supp=5, min_conf=0.99))
    tuples = terms.tokenise(terms.ordinals(df, ["no", "yes"]), found.dictionary, list("abc"))
    assert classify.coverage(classify.score(tuples, found.rules, 0)).first()["errors"] == 0
    assert any(len(r["pattern"]) > 1 for r in found.rules.collect())


@pytest.mark.parametrize("seed", [5, 6])
def test_cover_by_blocks_equals_cover_by_join(spark, monkeypatch, seed):
    rng = random.Random(seed)
    drawn = [sorted(rng.sample(range(9), 4)) for _ in range(150)]
    rows = [(i, t, int(3 in t or rng.random() < 0.2)) for i, t in enumerate(drawn)]
    rows += [(i + 150, t, c) for i, t, c in rows]  # repeated tuples
    table = spark.createDataFrame([(i + 1, list(p), int(3 in p)) for i, p in enumerate(sorted({tuple(sorted(rng.sample(range(9), rng.randint(1, 3)))) for _ in range(40)}, key=lambda p: (3 not in p, p)))], "place int, pattern array<int>, label int")
    df = spark.createDataFrame(rows, "tuple_id long, tokens array<int>, cls int")
    with monkeypatch.context() as patch:
        patch.setattr(classify, "matches", lambda *a: pytest.fail("a row per tuple and rule"))
        found, default = baselines.cover_classifier(table, df)
        by_blocks = [r["place"] for r in found.orderBy("place").collect()], default, sorted(baselines.first_match(df, found, default).collect())
    monkeypatch.setattr(classify, "BROADCAST_RULES", 0)
    found, default = baselines.cover_classifier(table, df)
    assert by_blocks == ([r["place"] for r in found.orderBy("place").collect()], default, sorted(baselines.first_match(df, found, default).collect()))
    assert by_blocks[0]


def test_two_runs_share_one_relation(spark, monkeypatch):
    """Queries of two runs build and write the relation once."""
    made = []
    df = spark.createDataFrame([(i, f"a{i % 2}", "yes" if i % 2 else "no", True) for i in range(50)], "tuple_id long, a string, cls string, is_train boolean")
    monkeypatch.setitem(rules.PROFILES, "tiny", Profile("tiny", ("a",), ("no", "yes"), lambda *_: made.append(1) or df, ""))
    monkeypatch.setattr(rules, "listing", lambda *_: ("as it is",))
    for options in (rules.APP, rules.MAJORITY):
        assert rules.mined(spark, "", "tiny", options)[2].rules.count() == 2
    assert made == [1]


def test_saved_model_mines_once(spark, monkeypatch):
    """The query of the saved model fits it and mines nothing beside that."""
    runs, mine = [], mining.mine
    monkeypatch.setattr(mining, "mine", lambda *a, **k: runs.append(1) or mine(*a, **k))
    rules.forget()
    assert surface.model_saved(spark, "/root/testdata/sf0.001").agg({"n": "sum"}).first()[0] > 0
    assert runs == [1]
