"""Sequential cover, model, SQL functions, versions, drift, level logs."""

import datetime
import math
import random

import pytest
from pyspark.sql import functions as F

from levelrules.functions import sql
from levelrules.operators import baselines, classify, mining, model, terms
from levelrules.sources import tables
from levelrules.streaming import scoring


def sequential_cover(rules, tuples, m):
    """One rule at a time, then the best prefix: the definition."""
    kept, rest, wrong, best = [], list(tuples), 0, None
    counts = [sum(1 for _, c in rest if c == i) for i in range(m)]
    best = (len(rest) - max(counts), 0, counts.index(max(counts)))
    for pattern, label in rules:
        met = [(t, c) for t, c in rest if set(pattern) <= set(t)]
        if any(c == label for _, c in met):
            kept.append((pattern, label))
            wrong += sum(c != label for _, c in met)
            rest = [(t, c) for t, c in rest if not set(pattern) <= set(t)]
            counts = [sum(1 for _, c in rest if c == i) for i in range(m)]
            errors = wrong + len(rest) - max(counts)
            if errors < best[0]:
                best = (errors, len(kept), counts.index(max(counts)))
    return [list(p) for p, _ in kept[: best[1]]], best[2]


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_cover_equals_the_sequential_one(spark, seed):
    rng = random.Random(seed)
    tuples = [(sorted(rng.sample(range(8), 4)), rng.randint(0, 1)) for _ in range(120)]
    rules = list({tuple(sorted(rng.sample(range(8), rng.randint(1, 3)))): rng.randint(0, 1) for _ in range(30)}.items())
    df = spark.createDataFrame([(i, t, c) for i, (t, c) in enumerate(tuples)], "tuple_id long, tokens array<int>, cls int")
    table = spark.createDataFrame([(i + 1, list(p), label) for i, (p, label) in enumerate(rules)], "place int, pattern array<int>, label int")
    got, default = baselines.cover_classifier(table, df)
    assert ([r["pattern"] for r in got.orderBy("place").collect()], default) == sequential_cover(rules, tuples, 2)


def test_cover_of_nothing(spark):
    df = spark.createDataFrame([], "tuple_id long, tokens array<int>, cls int")
    table = spark.createDataFrame([(1, [0], 1)], "place int, pattern array<int>, label int")
    got, default = baselines.cover_classifier(table, df)
    assert got.count() == 0 and default == 0


def test_model_round_trip_and_explanation(spark, tmp_path):
    rng = random.Random(4)
    rows = [(i, rng.choice("xyz"), rng.choice("pq"), None) for i in range(300)]
    rows = [(i, a, b, "yes" if a == "x" else "no") for i, a, b, _ in rows]
    df = spark.createDataFrame(rows, "tuple_id long, a string, b string, cls string")
    fitted = model.fit(df, ["a", "b"], min_supp=10, min_conf=0.9)
    assert {(r["pattern_text"], r["label"]) for r in fitted.rules().collect()} == {("a=x", "yes"), ("a=y", "no"), ("a=z", "no")}
    fitted.save(str(tmp_path / "m"))
    again = model.RuleModel.load(spark, str(tmp_path / "m"))
    assert again.log() and again.classes == ["no", "yes"]
    # a relation without a class, with an unknown value and a missing one
    new = spark.createDataFrame([(1, "x", "p"), (2, "never", "q"), (3, None, None)], "tuple_id long, a string, b string")
    got = {r["tuple_id"]: (r["pred"], r["origin"]) for r in again.transform(new).collect()}
    assert got == {1: ("yes", "rule"), 2: ("no", "default"), 3: ("no", "default")}
    assert [(r["place"], r["pattern_text"]) for r in again.explain(new, 1).collect()] == [(1, "a=x")]
    assert again.explain(new, 2).count() == 0


def test_sql_functions(spark):
    sql.register(spark)
    row = spark.sql("SELECT rule_conf(array(30L, 80L)) AS c, rule_bound(array(30L, 80L), 100L) AS u, rule_conf(array(5L, 0L, 0L)) AS one, rule_bound(array(3L, 9L, 1L), 9L) AS full").first()
    assert abs(row["c"] - 0.1547) < 1e-4 and abs(row["u"] - 0.2781) < 1e-4 and row["one"] == 1.0 and row["full"] == 1.0
    found = spark.sql("SELECT part FROM (SELECT array(1, 2, 3) AS p UNION ALL SELECT CAST(NULL AS ARRAY<INT>)) t, LATERAL pattern_parts(p)").collect()
    assert sorted(r["part"] for r in found) == [[1], [1, 2], [1, 3], [2], [2, 3], [3]]


def test_versions_in_force(spark):
    day = datetime.date
    versions = spark.createDataFrame([(1, day(2020, 1, 1)), (2, day(2021, 1, 1))], "version int, since date")
    events = spark.createDataFrame([(1, day(2019, 5, 1)), (2, day(2020, 1, 1)), (3, day(2025, 1, 1)), (4, None)], "id int, at date")
    assert {r["id"]: r["version"] for r in model.in_force(events, versions, "at", "since").collect()} == {1: None, 2: 1, 3: 2, 4: None}


def test_drift_windows(spark):
    rows = [(datetime.datetime(2020, 1, d), 0, p, c) for d, p, c in ((1, 0, 0.9), (1, 1, None), (2, 0, 0.8))]
    df = spark.createDataFrame(rows, "ts timestamp, cls int, pred int, conf double")
    got = sorted((r["tuples"], r["covered"], r["hits"]) for r in scoring.drift(df, "ts", "1 day").collect())
    assert got == [(1, 1, 1), (2, 1, 1)]


def test_empty_relation(spark):
    df = spark.createDataFrame([], "tuple_id long, a string, b string, cls string")
    r = mining.mine(df, ["a", "b"], ["no", "yes"], mining.Options(min_supp=0.01))
    assert r.rules.count() == 0 and r.weak.count() == 0
    tuples = terms.tokenise(terms.ordinals(df, ["no", "yes"]), r.dictionary, ["a", "b"])
    assert classify.coverage(classify.score(tuples, r.rules, 0)).first()["tuples"] == 0


def test_all_missing_attribute(spark):
    df = spark.createDataFrame([(i, "x" if i % 2 else "y", None, "yes" if i % 2 else "no") for i in range(40)], "tuple_id long, a string, b string, cls string")
    for mode, n in (("skip", 2), ("value", 3)):
        r = mining.mine(df, ["a", "b"], ["no", "yes"], mining.Options(min_supp=5), missing=mode)
        assert r.dictionary.count() == n
        assert r.rules.count() == 2
    assert r.weak.filter(F.col("len") == 1).count() == 1


@pytest.fixture(scope="module")
def codes(spark):
    """A land for every city, a code that says the city again, and a class that the city nearly tells."""
    rng = random.Random(9)
    rows = []
    for i in range(400):
        city = rng.choice(["a1", "a2", "b1", "b2"])
        code = "code-" + city if rng.random() > 0.02 else "code-other"
        rows.append((i, city, city[0], code, rng.choice("st"), "yes" if (city == "a1") != (rng.random() < 0.2) else "no"))
    return spark.createDataFrame(rows, "tuple_id long, city string, land string, code string, z string, cls string").cache(), rows


def named(result, rules):
    return {r["pattern_text"] for r in terms.with_text(rules, result.dictionary).collect()}


NAMES = ["city", "land", "code", "z"]


def test_cut_by_distribution(codes):
    """A refinement that hardly changes the classes goes: every pair within the gap of one of its terms, and no other."""
    df, rows = codes
    gap = 0.03
    options = mining.Options(min_supp=5, min_conf=0.99, use_cub=False, dependency="distribution", max_gap=gap, max_len=2)
    r = mining.mine(df, NAMES, ["no", "yes"], options)
    count = {}
    for _, *v, cls in rows:
        items = sorted(f"{n}={x}" for n, x in zip(NAMES, v))
        for p in [(i,) for i in items] + [(a, b) for a in items for b in items if a < b]:
            count.setdefault(p, [0, 0])[cls == "yes"] += 1
    share = {p: c[1] / sum(c) for p, c in count.items()}
    pairs = [p for p, c in count.items() if len(p) == 2 and sum(c) >= 5 and all(sum(count[q,]) >= 5 for q in p) and max(c) < sum(c) and all(max(count[q,]) < sum(count[q,]) for q in p)]
    expected = sum(any(round(abs(share[p] - share[q,]), 9) <= gap for q in p) for p in pairs)
    assert r.log[1]["td"] == expected > 0


def test_equivalence_scopes(codes):
    """``literal`` retires both of two terms that say the same, ``rarer`` one; ``frontier`` leaves what was found before."""
    df, _ = codes
    base = {"min_supp": 5, "min_conf": 0.25, "kind": "entropy", "min_dep_ratio": 0.9, "use_cub": False, "stop_at_confident": False, "max_len": 2}
    run = lambda **more: mining.mine(df, NAMES, ["no", "yes"], mining.Options(**base, **more))
    literal, rarer, frontier = run(equivalence="literal"), run(equivalence="rarer"), run(equivalence="rarer", retire_scope="frontier")
    said = lambda r: named(r, r.rules.filter("len = 1")) | named(r, r.weak.filter("len = 1"))
    assert not {"city=a1", "code=code-a1"} & said(literal)
    assert len({"city=a1", "code=code-a1"} & said(rarer)) == 1
    assert {"city=a1", "code=code-a1"} <= said(frontier)


def test_order_of_tokens_does_not_matter(codes):
    df, _ = codes
    one, other = (mining.mine(df, NAMES, ["no", "yes"], mining.Options(min_supp=5, min_conf=0.25, direction=d)) for d in ("desc", "asc"))
    assert named(one, one.rules) == named(other, other.rules) != set()
    assert other.dictionary.orderBy("token").first()["supp"] == other.dictionary.agg(F.min("supp")).first()[0]


def test_goodness_of_ones_own(codes):
    df, _ = codes
    share = lambda counts: F.greatest(*counts) / sum(counts[1:], counts[0])
    own, built_in = (mining.mine(df, NAMES, ["no", "yes"], mining.Options(min_supp=5, min_conf=0.8, kind=k)) for k in (share, "majority"))
    assert named(own, own.rules) == named(built_in, built_in.rules) != set()
    nats = mining.mine(df, NAMES, ["no", "yes"], mining.Options(min_supp=5, min_conf=0.4, kind="entropy_nats"))
    row = nats.rules.first()
    p = row["n_0"] / row["supp"]
    assert row["conf"] == pytest.approx(1 + sum(x * math.log(x) for x in (p, 1 - p) if x), abs=1e-8)


def test_a_run_goes_on_where_it_was(codes, tmp_path, monkeypatch):
    df, _ = codes
    options = mining.Options(min_supp=5, min_conf=0.25)
    whole = mining.mine(df, NAMES, ["no", "yes"], options)

    def broken(*args):
        raise RuntimeError("lost")

    at = f"file://{tmp_path}/run"
    with monkeypatch.context() as m:
        m.setattr(mining, "candidates", broken)
        with pytest.raises(RuntimeError):
            mining.mine(df, NAMES, ["no", "yes"], options, path=at)
    kept = {p.name: p.stat().st_mtime_ns for p in (tmp_path / "run").iterdir()}
    again = mining.mine(df, NAMES, ["no", "yes"], options, path=at)
    assert named(again, again.rules) == named(whole, whole.rules)
    assert all((tmp_path / "run" / n).stat().st_mtime_ns == t for n, t in kept.items())
    with pytest.raises(ValueError):
        mining.mine(df, NAMES, ["no", "yes"], mining.ablated(options, min_conf=0.5), path=at)


def test_attributes_of_any_name(spark):
    names = ["dictionary", "tokens", "weight", "token", "m", "value"]
    rows = [(i, *("x" if (i >> k) & 1 else "y" for k in range(6)), "yes" if i & 1 else "no") for i in range(64)]
    df = spark.createDataFrame(rows, ["tuple_id", *names, "cls"])
    r = mining.mine(df, names, ["no", "yes"], mining.Options(min_supp=5))
    assert named(r, r.rules) == {"dictionary=x", "dictionary=y"}


@pytest.mark.parametrize("limit", [0, 64])
def test_terms_by_map_or_join(spark, monkeypatch, limit):
    """Many-valued attributes are looked up by a join, also where it is shuffled; the tokens are the same."""
    monkeypatch.setattr(terms, "MAP_TERMS", limit)
    monkeypatch.setattr(terms, "BROADCAST_ROWS", 10 if not limit else 500_000)
    rng = random.Random(1)
    rows = [(i, f"v{rng.randrange(40)}" if rng.random() > 0.1 else None, rng.choice("ab"), 0) for i in range(300)]
    df = spark.createDataFrame(rows, "tuple_id long, a string, b string, cls int")
    d = terms.order_terms(terms.count_terms(df, ["a", "b"], 1), 5)
    token = {(r["attr"], r["value"]): r["token"] for r in d.collect()}
    got = {r["tuple_id"]: r["tokens"] for r in terms.tokenise(df, d, ["a", "b"]).collect()}
    assert got == {i: sorted(token[k] for k in (("a", a), ("b", b)) if k in token) for i, a, b, _ in rows}


def test_numbers_over_all_tasks(spark):
    rows = [(i * 7919 % 1000, i) for i in range(1000)]
    df = spark.createDataFrame(rows, "a int, b int").repartition(5)
    got = {r["b"]: r["at"] for r in tables.numbered(df, [F.desc("a")], "at", most=10).collect()}
    assert got == {b: 1000 - a for a, b in rows}


def test_discarded_tables_are_gone(spark, tmp_path):
    t = tables.written(spark.range(3), "t")
    assert tables.exists(spark, t._written_at)
    tables.discard(t, None, spark.range(1))
    assert not tables.exists(spark, t._written_at)


@pytest.mark.parametrize("kind", ["csv", "json", "orc"])
def test_other_formats(spark, tmp_path, kind):
    rows = [(1, "x", None), (2, None, "q")]
    df = spark.createDataFrame(rows, "tuple_id long, a string, b string")
    df.write.format(kind).save(f"{tmp_path}/{kind}")
    back = tables.load_as(spark, f"{tmp_path}/{kind}", kind, df.schema)
    assert sorted(map(tuple, back.collect())) == rows


def test_bucketed_tables_join_without_exchange(spark, tmp_path):
    for name in ("left_rules", "right_rules"):
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        tables.save_table(spark.range(100).withColumnRenamed("id", "k"), name, 4, "k")
    try:
        joined = spark.table("left_rules").hint("merge").join(spark.table("right_rules"), "k")
        assert joined.count() == 100
        assert "Exchange hashpartitioning" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        for name in ("left_rules", "right_rules"):
            spark.sql(f"DROP TABLE IF EXISTS {name}")
