"""The named methods themselves against brute force: windows that rise, patterns in linear time, disclosure, features, filters."""

import hashlib
import math
import random
import re
import time
import zlib
from collections import defaultdict
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from levelrules.llm import components, language_id, mixing, packing, pii, quality, simhash

TABLES = Path("/root/testdata/sf0.01")
M64 = (1 << 64) - 1


# packing


def test_the_window_count_rises_until_all_fit():
    rng = random.Random(5)
    for n in (3, 50, 300):
        sizes = [rng.randint(200, 2047) for _ in range(n)]
        least = math.ceil(sum(sizes) / 2048)
        free = packing.windows(sizes, room=float("inf"))
        assert all(a == 0 and b == sizes[i] for w in free for i, a, b in w) and len(free) >= least
        assert max(sum(b - a for _, a, b in w) for w in free) <= 2048
        tight = packing.windows(sizes)  # no room: the least count, and cuts
        assert len(tight) == least
        pieces = lambda found: sum(map(len, found))
        some = packing.windows(sizes, room=0.03 * sum(sizes))
        assert least <= len(some) <= math.floor(sum(sizes) * 1.03 / 2048) or len(some) == least
        assert pieces(free) <= pieces(some) <= pieces(tight)
    assert len(packing.windows([2047] * 10, room=float("inf"))) == 10 > math.ceil(20470 / 2048) - 1


def test_padding_of_a_table_stays_within_its_bound(spark):
    rng = random.Random(2)
    words = "stone river house night water green".split()
    rows = [(i, " ".join(rng.choices(words, k=rng.randint(20, 1500)))) for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    found = {}
    for room in (0.0, 0.05, 10.0):
        out = packing.pack(df, pieces_per_block=64, max_padding=room).toPandas()
        loads = out.groupby("sequence_id").length.sum()
        found[room] = len(loads), len(out)
        if room == 0.05:
            assert (2048 * len(loads) - loads.sum()) / loads.sum() <= 0.05 + 7 * 2048 / loads.sum()  # a last window per block
    assert found[0.0][0] < found[0.05][0] <= found[10.0][0] and found[10.0][1] <= found[0.05][1] < found[0.0][1]


# personal data


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = int(c) * (1 + i % 2)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def plain_spans(text):
    found = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    found += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        digits = re.sub("[^0-9]", "", m[0])
        if 14 <= len(digits) <= 19 and luhn(digits):
            found.append((m.start(), 2, m.end()))
    found += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return [(a, b, pii.KINDS[k]) for a, k, b in sorted(found)]


@pytest.mark.parametrize("letters", ["a@.b%", "0123456789.", "01 -", "+0123456789() .-", "a1@.-+ 0", "25.0@a é٣"])
def test_base_spans_equal_the_patterns(letters):
    rng, seen = random.Random(letters), 0
    for _ in range(6000):
        text = "".join(rng.choices(letters, k=rng.randint(0, 45)))
        expected = plain_spans(text)
        seen += len(expected)
        assert pii.base_spans(text) == expected, text
    assert seen > 10 or letters == "a@.b%"


def test_all_four_kinds_in_prose():
    rng = random.Random(8)
    kinds = defaultdict(int)
    for _ in range(400):
        parts = []
        for _ in range(12):
            digits = "".join(rng.choices("0123456789", k=rng.randint(13, 19)))
            check = next(c for c in "0123456789" if luhn(digits + c))
            card = rng.choice(["", " ", "-"]).join((digits + check)[i : i + 4] for i in range(0, len(digits) + 1, 4))
            parts.append(rng.choice([f"a.b{rng.randrange(99)}@mail.example.com", f"10.{rng.randrange(300)}.3.00{rng.randrange(300)}", card, f"+{rng.randrange(1, 99)} (0{rng.randrange(99)}) {rng.randrange(10**6)}-{rng.randrange(10**4)}", "word", ", then", "\n"]))
        text = rng.choice([" ", "", "; "]).join(parts)
        expected = plain_spans(text)
        assert pii.base_spans(text) == expected
        for _, _, kind in expected:
            kinds[kind] += 1
    assert all(kinds[k] > 20 for k in pii.KINDS)


@pytest.mark.parametrize("text", ["a" * 10**6 + " @", "1" * 10**6, "0" * 5000 + "7.1.1.1", "1.1.1." * 170_000, "@" * 10**6, "a@" * 500_000, "+1" * 500_000, "+1" + " " * 10**6, "1 " * 500_000, "a@b.c%" * 150_000], ids=lambda t: t[:6])
def test_long_runs_take_time_in_proportion(text):
    began = time.process_time()
    found = pii.base_spans(text)
    assert time.process_time() - began < 10
    if text.startswith("00"):
        assert found == [(0, len(text), "ip")]


def test_long_texts_go_through_the_operator(spark):
    texts = ["x" * 1_000_000, "7" * 1_000_000, "0" * 5000 + "1.2.3.4 " + "word " * 150_000, None, ""]
    df = spark.createDataFrame([(i, t, "en") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    found = {r["doc_id"]: r["n_ip"] for r in pii.find(df).collect()}
    assert found == {0: 0, 1: 0, 2: 1, 3: 0, 4: 0}
    assert packing.pack(df).agg(F.countDistinct("doc_id")).first()[0] == 5
    assert quality.predict(df, quality.train([])).count() == language_id.identify(df).count() == simhash.near_duplicates(df).count() == 5


def plain_disclosure(texts, support, at):
    """Every pair of entity and term by the formula, over the distinct texts."""
    texts = sorted({t or "" for t in texts})
    words = {t: {w.lower() for w in pii.WORD.findall(t)} for t in texts}
    n_t, n_e, n_te = defaultdict(int), defaultdict(int), defaultdict(int)
    for t in texts:
        for w in words[t]:
            n_t[w] += 1
        near = [(m.start(), m.end(), m[0].lower()) for m in pii.WORD.finditer(t)]
        pairs = defaultdict(set)
        for a, b, kind in plain_spans(t):
            before, behind = [x[2] for x in near if x[0] < a][-pii.WINDOW :], [x[2] for x in near if x[0] >= b][: pii.WINDOW]
            pairs[pii.entity(t, (a, b, kind))] |= {*before, *behind}
        for e, ws in pairs.items():
            n_e[e] += 1
            for w in ws:
                n_te[e, w] += 1
    total = len(texts)
    out = {(e, w): math.log(total * n / (n_t[w] * n_e[e])) / math.log(max(total / n_e[e], 1 + 1e-9)) for (e, w), n in n_te.items() if n >= support}
    return {k: v for k, v in out.items() if v >= at}


def test_disclosure_equals_the_formula(spark):
    rng = random.Random(3)
    common = "stone river house night water green light tower".split()
    texts = []
    for i in range(120):
        words = rng.choices(common, k=30)
        who = rng.randrange(6)
        words.insert(15, f"user{who}@mail.example.com" if who < 3 else f"10.0.0.{who}")
        if rng.random() < 0.8:
            words.insert(13, f"name{'abcdef'[who]}")
        if rng.random() < 0.5:
            words.insert(17, rng.choice(["namea", "nameb", "namec"]))
        texts.append(" ".join(words))
    texts += texts[:10] * 5 + [None, "", *(" ".join(rng.choices(common, k=12)) for _ in range(60))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {(r["entity"], r["term"]): r["disclosure"] for r in pii.disclosures(df, 3, 0.2).collect()}
    expected = plain_disclosure(texts, 3, 0.2)
    assert set(found) == set(expected) and len(found) > 6
    assert all(abs(found[k] - v) < 1e-9 for k, v in expected.items())


# quality and language


def mixed(h):
    h = (h ^ (h >> 31)) * 0xBF58476D1CE4E5B9 & M64
    return h ^ (h >> 29)


ODD = 0x9E3779B97F4A7C15


def plain_grams(points, sizes):
    out = []
    for n in sizes:
        for i in range(len(points) - n + 1):
            part = points[i : i + n]
            if all(c != 32 for c in part[1:-1]):
                h = n
                for c in part:
                    h = (h * ODD + c) & M64
                out.append(mixed(h))
    return out


def plain_buckets(text):
    points = [32, *(max(32, ord(c)) for c in text), 32]
    words, at = [], 0
    for run in re.findall(r"[^ ]+", "".join(map(chr, points))):
        words.append(mixed((sum(ord(c) * pow(ODD, i, 1 << 64) for i, c in enumerate(run)) + 7) & M64))
    pairs = [mixed((a * 3 + b) & M64) for a, b in zip(words, words[1:])]
    return sorted((h * ODD & M64) >> (64 - quality.BUCKETS_LOG2) for h in (*words, *pairs, *plain_grams(points, quality.SIZES)))


TEXTS = ["the stone house", "", "é", "a b", "naïve  naïve\tnaïve", "x" * 70, "日本 語 abc, 12."]


def test_quality_features_and_scores_equal_plain_ones():
    rng = np.random.default_rng(1)
    model = quality.Model(rng.standard_normal(1 << quality.BUCKETS_LOG2), 0.3)
    column = pa.array(TEXTS, pa.large_string())
    buckets, of = quality.text_buckets(column)
    scores = model.score(column)
    for i, text in enumerate(TEXTS):
        own = plain_buckets(text)
        assert sorted(buckets[of == i].tolist()) == own, text
        mean = sum(model.margin[b] for b in own) / max(1, len(own))
        assert scores[i] == pytest.approx(1 / (1 + math.exp(-(mean + 0.3))))


def test_quality_learns_by_the_gradient():
    """One step of the learner moves outputs as the derivative of the log loss says."""
    rows = [(np.array([3, 9], np.int32), np.array([0.25, 0.75], np.float32), 1), (np.array([9], np.int32), np.array([1.0], np.float32), 0)]
    added, bias = quality.train_softmax(rows, 2)
    p = lambda w, b: 1 / (1 + math.exp(-((w @ (added[b, 1] - added[b, 0])) + bias[1] - bias[0])))
    assert p(rows[0][1], rows[0][0]) > 0.9 and p(rows[1][1], rows[1][0]) < 0.1


def test_samples_are_bounded_in_bytes(spark):
    docs = spark.createDataFrame([(i, "word " * 1000) for i in range(20)] + [(3, "other " * 500)] * 3, "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(20)] + [(3, 1)], "doc_id long, label int")
    assert len(quality.sampled(docs, labels, 100)) == 21  # id 3 has two texts, one of them in three equal rows
    assert len(quality.sampled(docs, labels, 100, 12_000)) == 2 and len(quality.sampled(docs, labels, 5)) == 5


def plain_language_grams(text):
    from levelrules.llm import features

    low = features.lower()
    points = [32, *(int(low[ord(c)]) for c in text), 32]
    return plain_grams(points, language_id.SIZES)


def test_language_filters_equal_plain_sets(spark):
    words = {"xa": "stone river house night water", "xb": "pierre rivière maison nuit eau", "xc": "камень река дом ночь вода"}
    rng = random.Random(4)
    rows = [(i, " ".join(rng.choices(words[lang].split(), k=12)), lang) for i, lang in enumerate(sorted(words) * 30)]
    filters = language_id.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    holds = {lang: defaultdict(int) for lang in words}
    for _, text, lang in rows:
        for g in set(plain_language_grams(text)):
            holds[lang][g] += 1
    sets = {lang: {g for g, n in held.items() if n >= max(2, 0.02 * 30)} for lang, held in holds.items()}
    assert filters.languages == sorted(words)
    texts = [*(r[1] for r in rows[:30]), "stone maison вода", "12 !", "qqq zzz", ""]
    names, scores = filters.score(pa.array(texts, pa.large_string()))
    for text, name, score in zip(texts, names, scores):
        hits = {lang: sum(g in s for g in plain_language_grams(text)) for lang, s in sets.items()}
        if not any(c.isalpha() for c in text):
            assert (name, score) == ("und", 0)
        elif any(hits.values()):
            assert name == max(sorted(hits), key=hits.get)
            assert score == pytest.approx(hits[name] / sum(hits.values()), abs=0.02)  # but for what is left of false hits


@pytest.mark.skipif(not TABLES.exists(), reason="the given tables are elsewhere")
def test_held_out_accuracy(spark):
    docs, labels = (spark.read.parquet(f"{TABLES}/{t}.parquet") for t in ("documents", "labels"))
    lang = language_id.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out and lang is not null and lang_pred <> 'und'")
    row = lang.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int")).alias("right"), F.count(F.lit(1)).alias("n")).first()
    assert row["n"] > 100 and row["right"] > 0.95
    scored = quality.classify(docs, labels).join(labels, "doc_id").filter("held_out").select("score", "quality").toPandas()
    good, bad = scored[scored.quality == 1].score.to_numpy(), scored[scored.quality == 0].score.to_numpy()
    assert len(bad) > 5 and (good[:, None] > bad).mean() > 0.9
    assert all(zlib.crc32(str(i).encode()) % 5 != 0 for i in [r["doc_id"] for r in quality.classify(docs, labels).filter("not held_out").limit(50).collect()])


# simhash


def test_groups_heavy_at_every_level(spark, monkeypatch):
    """Fingerprints that share all bits but the last few are dealt out until groups are small; all pairs are found."""
    monkeypatch.setattr(simhash, "HEAVY", 4)
    rng = np.random.default_rng(3)
    codes = np.unique(np.uint64(0xABCDEF0123456000) ^ rng.integers(0, 1 << 12, 160, dtype=np.uint64))
    df = spark.createDataFrame([(int(c),) for c in codes.view(np.int64)], "fp long")
    roots = {r["node"]: r["root"] for r in components.components(simhash.links(df)).collect()}
    root = np.arange(len(codes))
    for i in range(len(codes)):
        for j in np.flatnonzero(np.bitwise_count(codes[:i] ^ codes[i]) <= 2):
            root[root == root[i]] = root[j]
    label = [roots.get(int(c), int(c)) for c in codes.view(np.int64)]
    assert len(set(zip(label, root))) == len(set(label)) == len(set(root))


# the pipeline's stages, each against a plain version of its own


def test_every_stage_equals_a_plain_version(spark, tmp_path):
    import corpus_pipeline
    from tests.llm.test_ops import ids_of, prose, settled

    rng = random.Random(21)
    texts = [prose("en" if i % 2 else "fr", 60 + i % 40, 7000 + i) for i in range(60)]
    texts += [" ".join([*t.split()[:-1], "changed"]) for t in texts[:8]] + texts[8:12] + [None, "", "12 !!", prose("en", 3000, 9)]
    texts += [f"{prose('en', 12, 900 + i)} ask zorbl at boss@corp.example.com {prose('fr', 12, 990 + i)}" for i in range(6)]
    rows = [(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3)
    labels = spark.createDataFrame([(i, i % 2, int(rng.random() < 0.2)) for i in range(50)], "doc_id long, quality int, toxic int")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    at, stages = spark.read.parquet(f"{tmp_path}/documents.parquet"), dict(corpus_pipeline.STAGES)

    def run(name):
        nonlocal at
        before = {r["doc_id"]: r["text"] for r in at.collect()}
        out = stages[name](spark, at, str(tmp_path))
        out.write.parquet(f"{tmp_path}/{name.replace(' ', '_')}")
        at = spark.read.parquet(f"{tmp_path}/{name.replace(' ', '_')}")
        return before, [r.asDict() for r in at.collect()]

    before, after = run("language id")
    assert sorted(r["doc_id"] for r in after) == sorted(i for i, t in before.items() if t and any(c.isalpha() for c in t))

    before, after = run("near copies")
    words = {i: t.lower().split() for i, t in before.items()}
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for i, w in words.items()}
    group = {i: i for i in sets}
    for a in sets:
        for b in sets:
            if a < b and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                low, high = sorted((group[a], group[b]))
                group = {i: low if g == high else g for i, g in group.items()}
    assert sorted(r["doc_id"] for r in after) == sorted(set(group.values())) and len(after) < len(before)

    before, after = run("personal data")
    risky = defaultdict(dict)
    for (e, w), level in plain_disclosure(before.values(), pii.SUPPORT, pii.GENERALISE_AT).items():
        risky[e][w] = level
    for r in after:
        text = before[r["doc_id"]]
        base = plain_spans(text)
        levels = {}
        for s in base:
            for w, level in risky[pii.entity(text, s)].items():
                levels[w] = max(level, levels.get(w, 0))
        extra = [(m.start(), m.end(), "term_removed" if levels[m[0].lower()] >= pii.REMOVE_AT else "term") for m in pii.WORD.finditer(text) if m[0].lower() in levels and not any(a < m.end() and m.start() < b for a, b, _ in base)]
        for a, b, kind in sorted(base + extra, reverse=True):
            text = text[:a] + ("" if kind == "term_removed" else f"[{kind.upper()}]") + text[b:]
        assert r["text"] == text
    assert any("[EMAIL]" in r["text"] for r in after) and not any("zorbl" in r["text"] for r in after)

    before, after = run("mixing")
    source = spark.read.parquet(f"{tmp_path}/personal_data")
    narrow = mixing.members(source, mixing.classifier(source, labels)).collect()
    p, n = np.array([r["p"] for r in narrow]), np.array([float(r["tokens"]) for r in narrow])
    names = mixing.classifier(source, labels).names
    rate = settled(p, n, (n @ p) * np.array([mixing.FACTORS[d] for d in names]), mixing.MOST_RATE)
    times = defaultdict(int)
    for r in after:
        assert r["text"] == before[r["doc_id"]]
        times[r["doc_id"]] += 1
    clear = [(r["doc_id"], x) for r, x in zip(narrow, rate) if abs(x - r["u"]) % 1 > 0.05]
    assert len(clear) > 0.7 * len(narrow) and all(times[i] == math.floor(x) + (u < x % 1) for i, x in clear for u in [next(r["u"] for r in narrow if r["doc_id"] == i)])

    counts = dict(times)
    before, after = run("packing")
    pieces = defaultdict(list)
    for r in after:
        pieces[r["doc_id"]].append(r)
    assert set(pieces) == set(before)
    for i, own in pieces.items():
        whole = ids_of(before[i], 1).tolist()
        assert sum(r["length"] for r in own) == counts[i] * len(whole)
        assert all(list(r["ids"]) == whole[r["start"] : r["start"] + r["length"]] for r in own)
    by_sequence = defaultdict(list)
    for r in after:
        by_sequence[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in by_sequence.values():
        own.sort()
        assert [o for o, _ in own] == np.cumsum([0, *(n for _, n in own)])[:-1].tolist() and sum(n for _, n in own) <= packing.CAPACITY
    assert hashlib.sha256(b"").hexdigest()
