"""The miner and what surrounds it: worked examples, invariants, brute force."""

import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from levelrules.functions import measures
from levelrules.operators import baselines, classify, mining, terms, tree
from levelrules.sources.profiles import toy


def entropy_confidence(counts):
    n = sum(counts)
    return round(1 - sum(-c / n * math.log(c / n) for c in counts if c) / math.log(len(counts)), 9)


@pytest.fixture(scope="module")
def small(spark):
    rng = random.Random(3)
    rows = []
    for i in range(400):
        a, b, c = rng.choice("xyz"), rng.choice("pq"), rng.choice("uvw")
        cls = "yes" if (a == "x") == (b == "p") and rng.random() < 0.95 else rng.choice(["yes", "no", "no"])
        rows.append((i, a, b if rng.random() > 0.1 else None, c, cls))
    return spark.createDataFrame(rows, "tuple_id long, a string, b string, c string, cls string").cache(), rows


def brute(rows, min_supp, min_conf, classes=("no", "yes")):
    """Minimal confident frequent patterns by trying all of them."""
    seen = {}
    for _, *values, cls in rows:
        items = [f"{n}={v}" for n, v in zip("abc", values) if v is not None]
        for k in (1, 2, 3):
            for p in itertools.combinations(items, k):
                seen.setdefault(p, [0, 0])[classes.index(cls)] += 1
    good = {p for p, c in seen.items() if sum(c) >= min_supp and entropy_confidence(c) >= min_conf}
    return {" & ".join(p): tuple(seen[p]) for p in good if not any(q in good for k in range(1, len(p)) for q in itertools.combinations(p, k))}


def found(result):
    return {r["pattern_text"]: (r["n_0"], r["n_1"]) for r in terms.with_text(result.rules, result.dictionary).collect()}


@pytest.mark.parametrize("counting", ["auto", "frontier", "anchor", "explode", "bitmap", "trie"])
@pytest.mark.parametrize("use_cub", [True, False])
def test_rules_equal_brute_force(small, counting, use_cub):
    df, rows = small
    r = mining.mine(df, list("abc"), ["no", "yes"], mining.Options(min_supp=10, min_conf=0.4, counting=counting, use_cub=use_cub))
    assert found(r) == brute(rows, 10, 0.4) != {}
    for level in r.log:
        assert level["created"] == sum(level[k] for k in ("ms", "harvested", "cub", "td", "retired", "alive"))


def test_weights_and_partitions_do_not_matter(small):
    df, _ = small
    one = mining.mine(df.repartition(7), list("abc"), ["no", "yes"], mining.Options(min_supp=10, min_conf=0.4, weighted=False))
    assert found(one) == found(mining.mine(df, list("abc"), ["no", "yes"], mining.Options(min_supp=10, min_conf=0.4)))


def test_toys(spark):
    r = mining.mine(toy(spark, "interaction"), ["temp", "humid"], ["no", "yes"], mining.Options(min_supp=3))
    assert found(r) == {"humid=high & temp=hot": (3, 0)}
    r = mining.mine(toy(spark, "subsumed"), ["temp", "humid"], ["no", "yes"], mining.Options(min_supp=2))
    assert found(r) == {"temp=mild": (0, 3), "temp=hot": (6, 0), "humid=high": (4, 0)}
    # a tree stops at the root of the first, and hides the evidence on humidity in the second
    rows = terms.ordinals(toy(spark, "interaction"), ["no", "yes"])
    nodes = tree.grow(rows, ["temp", "humid"], 2)
    assert tree.prune(nodes).count() == 1
    rows = terms.ordinals(toy(spark, "subsumed"), ["no", "yes"])
    nodes = tree.prune(tree.grow(rows, ["temp", "humid"], 2))
    case = spark.createDataFrame([(0, "cool", "high", 0)], "tuple_id long, temp string, humid string, cls int")
    assert tree.predict(case, nodes, ["temp", "humid"]).first()["pred"] == 1
    tuples = terms.tokenise(case, r.dictionary, ["temp", "humid"])
    assert classify.score(tuples, r.rules, 1).first()["pred"] == 0


def test_bound_example_and_curve(spark):
    df = spark.createDataFrame([(30, 80)], "a long, b long")
    n = [F.col("a"), F.col("b")]
    row = df.select(measures.confidence(n).alias("c"), measures.conf_upper_bound(n, 100).alias("u"), measures.conf_upper_bound(n, 100, "majority").alias("m")).first()
    assert abs(row["c"] - 0.1547) < 1e-4 and abs(row["u"] - 0.2781) < 1e-4 and row["m"] == 0.8
    curve = [r[0] for r in spark.range(101).select(measures.confidence_of_gap(F.col("id") / 100)).collect()]
    assert curve == sorted(curve) and curve[0] == 0 and curve[-1] == 1


@pytest.mark.parametrize("m", [2, 3, 4])
def test_bound_is_the_best_specialisation(spark, m):
    rng = random.Random(m)
    cases = [[rng.randint(0, 7) for _ in range(m)] for _ in range(40)]
    cases = [(i, c, rng.randint(1, sum(c))) for i, c in enumerate(cases) if sum(c)]
    for s in {c[2] for c in cases}:
        df = spark.createDataFrame([(i, *c) for i, c, k in cases if k == s], "i long, " + ", ".join(f"n_{j} long" for j in range(m)))
        got = {r["i"]: r["u"] for r in df.select("i", measures.conf_upper_bound([F.col(f"n_{j}") for j in range(m)], s).alias("u")).collect()}
        for i, c, k in cases:
            if k == s:
                best = max(entropy_confidence(x) for x in itertools.product(*(range(v + 1) for v in c)) if sum(x) >= s)
                assert abs(got[i] - best) < 1e-8


def test_dependencies(spark):
    rng = random.Random(9)
    rows = []
    for i in range(300):
        city = rng.choice(["a1", "a2", "b1", "b2"])
        rows.append((i, city, city[0], "code-" + city, rng.choice("st"), rng.choice(["no", "yes"])))
    df = spark.createDataFrame(rows, "tuple_id long, city string, land string, code string, z string, cls string")
    attributes = ["city", "land", "code", "z"]
    r = mining.mine(df, attributes, ["no", "yes"], mining.Options(min_supp=5, min_conf=0.99, min_dep_ratio=0.9, use_cub=False, equivalence="rarer"))
    deps = r.dependencies.filter("level = 2").collect()
    names = {x["token"]: f"{x['attr']}={x['value']}" for x in r.dictionary.collect()}
    facts = {(names[x["rest"][0]], names[x["term"]], x["bwd"] > 0.9) for x in deps}
    assert ("city=a1", "land=a", False) in facts and ("city=a1", "code=code-a1", True) in facts and ("land=a", "city=a1", False) not in facts
    assert r.log[0]["td"] == 0 and r.log[1]["td"] > 0 and r.log[1]["retired"] >= 0
    off = mining.mine(df, attributes, ["no", "yes"], mining.Options(min_supp=5, min_conf=0.99, min_dep_ratio=1.0, use_cub=False, max_len=2))
    assert all(x["td"] == 0 for x in off.log)


def test_scoring_and_charts(small):
    df, _ = small
    r = mining.mine(df, list("abc"), ["no", "yes"], mining.Options(min_supp=10, min_conf=0.7, kind="majority"))
    tuples = terms.tokenise(terms.ordinals(df, ["no", "yes"]), r.dictionary, list("abc"))
    scored = classify.score(tuples, r.rules, 0).cache()
    c = classify.coverage(scored).first()
    assert c["tuples"] == 400 and c["covered_hits"] + c["other_hits"] + c["errors"] == 400
    for chart in (classify.quantile_chart(scored), classify.ntile_chart(scored), classify.fixed_chart(scored, [0.9, 0.8])):
        assert chart.agg(F.sum("size")).first()[0] == c["covered"] and chart.agg(F.sum("hits")).first()[0] == c["covered_hits"]
    majority = max(df.groupBy("cls").count().collect(), key=lambda x: x["count"])["count"] / 400
    assert c["accuracy"] > majority


def test_frequent_sets_equal_fpgrowth(spark, small):
    from pyspark.ml.fpm import FPGrowth

    df, _ = small
    r = baselines.frequent_sets(df, list("abc"), ["no", "yes"], 20)
    got = {(r_["pattern_text"], r_["supp"]) for r_ in terms.with_text(r.weak, r.dictionary).collect()}
    items = df.select(F.array_compact(F.array(*[F.concat(F.lit(f"{c}="), c) for c in "abc"])).alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=20 / 400).fit(items)
    assert got == {(" & ".join(sorted(x["items"])), x["freq"]) for x in model.freqItemsets.collect()}


def plain_beam(tuples, m, beam, min_cover, alpha):
    """The ordered list by trying every pattern of the beam on every tuple."""
    rest, found = list(tuples), []
    while len(rest) >= min_cover:
        base = [sum(c == i for _, c in rest) for i in range(m)]
        stars, best = [()], None
        while stars:
            pool = {}
            for star in stars:
                for token in {t for tokens, _ in rest if set(star) <= set(tokens) for t in tokens} - set(star):
                    pattern = tuple(sorted((*star, token)))
                    counts = [sum(c == i for tokens, c in rest if set(pattern) <= set(tokens)) for i in range(m)]
                    if sum(counts) >= min_cover:
                        pool[pattern] = (round((max(counts) + 1) / (sum(counts) + m), 12), counts)
            order = sorted(pool, key=lambda p: (-pool[p][0], len(p), p))
            for p in order:
                value, counts = pool[p]
                ratio = sum(2 * c * math.log(c / sum(counts) / (max(b, 1e-9) / sum(base))) for c, b in zip(counts, base) if c)
                if ratio >= alpha:
                    if best is None or (-value, len(p), p) < (-best[0], len(best[1]), best[1]):
                        best = (value, p, counts)
                    break
            stars = [p for p in order[:beam] if sum(pool[p][1]) > max(pool[p][1]) and (best is None or (max(pool[p][1]) + 1) / (max(pool[p][1]) + m) > best[0])]
        if best is None:
            break
        found.append((list(best[1]), best[2].index(max(best[2])), best[2]))
        rest = [(t, c) for t, c in rest if not set(best[1]) <= set(t)]
    return found


@pytest.mark.parametrize("seed", [1, 2])
def test_beam_cover_equals_the_plain_one(spark, seed):
    rng = random.Random(seed)
    tuples = []
    for _ in range(150):
        tokens = [rng.randrange(3), 3 + rng.randrange(3), 6 + rng.randrange(2)]
        tuples.append((tokens, int((tokens[0] == 0) != (tokens[1] == 3)) if rng.random() < 0.9 else rng.randrange(2)))
    df = spark.createDataFrame([(i, t, c) for i, (t, c) in enumerate(tuples)], "tuple_id long, tokens array<int>, cls int")
    got = baselines.beam_cover(df, 2, beam=3, min_cover=8, alpha=3.0)
    assert got == plain_beam(tuples, 2, 3, 8, 3.0) and len(got) > 1


def test_growing_learner_describes_the_classes(spark):
    """Two exact rules are found, noise adds none, and the set is never longer to describe than without a rule."""
    rng = random.Random(6)
    rows = []
    for i in range(600):
        tokens = [rng.randrange(3), 3 + rng.randrange(3), 6 + rng.randrange(4)]
        rows.append((i, tokens, int(tokens[0] == 0 and tokens[1] == 3 or tokens[0] == 1 and tokens[1] == 4)))
    df = spark.createDataFrame(rows, "tuple_id long, tokens array<int>, cls int")
    found = baselines.grow_prune(df, 2)
    assert sorted(r for r, _, _ in found) == [[0, 3], [1, 4]] and all(label == 1 and counts[0] == 0 for _, label, counts in found)
    noise = spark.createDataFrame([(i, [rng.randrange(3), 3 + rng.randrange(3)], rng.randrange(2)) for i in range(200)], "tuple_id long, tokens array<int>, cls int")
    grower = baselines._Grower(noise.withColumn("weight", F.lit(1)), 1, 6)
    rules = [r for r, label, _ in baselines.grow_prune(noise, 2) if label == 1]
    assert all(grower.bits(rules) <= grower.bits([x for x in rules if x != r]) for r in rules)
    assert baselines.rule_bits(2, 10) > baselines.rule_bits(1, 10) > 0 and baselines.exception_bits(50, 50, 5, 5) > baselines.exception_bits(50, 50, 0, 0)


def plain_tree(rows, names, m, min_rows=2):
    """(depth, test, counts, split) of every node by the definition."""
    found = []

    def info(counts):
        n = sum(counts)
        return -sum(c / n * math.log2(c / n) for c in counts if c)

    def visit(own, depth, test):
        counts = [sum(c == i for _, c in own) for i in range(m)]
        split = None
        if len(own) >= 2 * min_rows and max(counts) < len(own):
            able = []
            for i, name in enumerate(names):
                groups = {}
                for values, c in own:
                    groups.setdefault(values[i], [0] * m)[c] += 1
                sizes = [sum(g) for g in groups.values()]
                gain = round(info(counts) - sum(s * info(g) for s, g in zip(sizes, groups.values())) / len(own), 9)
                part = round(info(sizes), 9)
                if sum(s >= min_rows for s in sizes) >= 2 and gain > 0 and part > 0:
                    able.append((round(gain / part, 9), gain, name, i))
            if able:
                mean = sum(a[1] for a in able) / len(able)
                split = min((a for a in able if a[1] >= mean - 1e-9), key=lambda a: (-a[0], -a[1], a[2]))
        found.append((depth, test, tuple(counts), split and split[2], id(own)))
        children = []
        if split:
            for value in sorted({v[split[3]] for v, _ in own}):
                children.append(visit([r for r in own if r[0][split[3]] == value], depth + 1, f"{split[2]}={value}"))
        return {"counts": counts, "split": split and split[3], "children": {c["value"]: c for c in children}, "value": test.split("=", 1)[1] if test else None}

    return visit(rows, 0, None), [f[:4] for f in found]


def plain_upper(e, n, cf):
    from statistics import NormalDist

    if not n:
        return 0.0
    if not e:
        return n * (1 - cf ** (1 / n))
    z, f = NormalDist().inv_cdf(1 - cf), e / n
    return n * (f + z * z / (2 * n) + z * math.sqrt(max(0.0, f / n - f * f / n + z * z / (4 * n * n)))) / (1 + z * z / n)


def plain_prune(node, cf):
    own = plain_upper(sum(node["counts"]) - max(node["counts"]), sum(node["counts"]), cf)
    if node["split"] is None:
        return own
    below = sum(plain_prune(c, cf) for c in node["children"].values())
    if own <= below + tree.SLACK:
        node["split"], node["children"] = None, {}
        return own
    return below


def plain_predict(node, values):
    while node["split"] is not None and values[node["split"]] in node["children"]:
        node = node["children"][values[node["split"]]]
    return node["counts"].index(max(node["counts"]))


@pytest.mark.parametrize("seed,cf", [(1, 0.25), (2, 0.01), (3, 0.25)])
def test_tree_equals_the_plain_one(spark, seed, cf):
    """Growing, pruning at two levels and prediction, with values that hold any sign and an attribute of a reserved name."""
    rng = random.Random(seed)
    names = ["node", "a/b", "split"]
    rows = []
    for _ in range(160):
        v = (rng.choice(["x/y", "x", "="]), rng.choice("pqr"), rng.choice(["1", "2"]))
        rows.append((v, int((v[0] == "x/y") == (v[1] == "p")) if rng.random() < 0.85 else rng.randrange(2)))
    df = spark.createDataFrame([(i, c, *v) for i, (v, c) in enumerate(rows)], "tuple_id long, cls int, node string, `a/b` string, split string")
    root, listed = plain_tree(rows, names, 2)
    grown = tree.grow(df, names, 2)
    same = lambda nodes: sorted((r["depth"], f"{r['attr']}={r['value']}" if r["attr"] else "", (r["n_0"], r["n_1"]), r["split"] or "") for r in nodes.collect())
    assert same(grown) == sorted((d, t or "", c, s or "") for d, t, c, s in listed) and len(listed) > 4
    cut = tree.prune(grown, cf)
    plain_prune(root, cf)
    count = lambda node: 1 + sum(map(count, node["children"].values()))
    assert cut.count() == count(root)
    new = [(1000 + i, 0, rng.choice(["x/y", "x", "never"]), rng.choice("pqrs"), rng.choice("12")) for i in range(60)]
    got = {r["tuple_id"]: r["pred"] for r in tree.predict(spark.createDataFrame(new, df.schema), cut, names).collect()}
    assert got == {i: plain_predict(root, (a, b, c)) for i, _, a, b, c in new}


def test_tree_grows_until_no_node_splits(spark):
    """A chain of decisions deeper than any former limit is learnt in full."""
    names = [f"a{i}" for i in range(8)]
    rng, table = random.Random(3), []
    for i in range(9):  # the first attribute that is 1 decides; those behind it say nothing
        for _ in range(2 ** (11 - i)):
            table.append((len(table), i % 2, *("0" if j < i else "1" if j == i else rng.choice("01") for j in range(8))))
    rows = spark.createDataFrame(table, ["tuple_id", "cls", *names])
    nodes = tree.grow(rows, names, 2)
    assert nodes.agg(F.max("depth")).first()[0] > 6 and nodes.filter("split is null").agg(F.sum("errors")).first()[0] == 0


def test_tree_of_nothing(spark):
    rows = spark.createDataFrame([], "tuple_id long, cls int, a string")
    nodes = tree.prune(tree.grow(rows, ["a"], 2))
    assert nodes.count() == 1 and tree.predict(rows, nodes, ["a"]).count() == 0
