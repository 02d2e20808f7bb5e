"""Every corpus operator against plain versions, on small tables with nulls, ties, copies and long texts."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from levelrules.llm import components, language_id, media, mixing, packing, pii, quality, simhash, token_file, tokens, vectors, warc

WORDS = {"en": "the and of stone river house night water green light tower", "fr": "les des une maison rivière nuit été forêt verte lumière où"}


def prose(lang, n, seed):
    rng = random.Random(seed)
    return " ".join(rng.choice(WORDS[lang].split()) + rng.choice(["", "", ".", ","]) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    out = [(i, prose("en" if i % 2 else "fr", 20 + i % 50, i), "en" if i % 2 else "fr") for i in range(80)]
    out += [(100, out[3][1], "en"), (101, out[3][1], "en"), (101, out[3][1], "en"), (102, None, None), (103, "", "en"), (104, "12 34 !!", None), (None, "stone river", "en")]
    out += [(105, prose("en", 6000, 5), "en"), (106, prose("en", 200, 9) + " write to jo.doe@mail.example.com or +1 (988) 555-2485, 10.0.0.256 10.2.3.4 card 4041894974608795", "en")]
    return out


@pytest.fixture(scope="module")
def docs(spark, rows):
    """Extra columns carry names that operators might use themselves."""
    full = [(i, t, lang, "s", "x", 1.5, i) for i, t, lang in rows]
    return spark.createDataFrame(full, "doc_id long, text string, lang string, source string, row string, u double, fp long").repartition(3).cache()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


@pytest.fixture(scope="module")
def labels(spark, rows):
    return spark.createDataFrame([(i, i % 2, 0 if i % 3 else 1) for i, _, _ in rows[:80]] + [(None, 1, 0), (5, None, None)], "doc_id long, quality int, toxic int")


def ids_of(text, end):
    e = tokens.encoder(tokens.default_path()).tokenizer.encode(text or "", add_special_tokens=False).ids
    return np.array([*e, end], "<u4")


def test_word_encoder_equals_the_library():
    import pyarrow as pa

    cases = ["", "don't it's x's 12 á é b <|endoftext|>x", "a<|startoftext|>b", "　x\x1cy\x85z ΑΣ Σ İ ﬁ " + "q" * 3000, "A.B, c!? 'S", "é. É,", "ß÷ÿ."]
    encode = tokens.WordEncoder(tokens.default_path())
    ids, ends = encode(pa.array(cases, pa.large_string()))
    for n, text in enumerate(cases):
        assert ids[ends[n] : ends[n + 1]].tolist() == encode.tokenizer.encode(text, add_special_tokens=False).ids, text


def test_packing(docs, rows, empty):
    found = packing.pack(docs, pieces_per_block=16, keep_ids=True).toPandas()
    by_sequence = found.sort_values(["sequence_id", "offset"]).groupby("sequence_id")
    assert (by_sequence.length.cumsum() - found.sort_values(["sequence_id", "offset"]).length == found.sort_values(["sequence_id", "offset"]).offset).all()
    assert by_sequence.length.sum().max() <= packing.CAPACITY
    whole = {i: ids_of(t, 1) for i, t, _ in rows if i is not None}
    for p in found.itertuples():
        if p.doc_id == p.doc_id:
            part = whole[int(p.doc_id)][p.start : p.start + p.length]
            assert p.ids_crc32 == zlib.crc32(part.tobytes()) and list(p.ids) == part.tolist() and p.doc_tokens == len(whole[int(p.doc_id)])
    assert found.length.sum() == sum(len(ids_of(t, 1)) for _, t, _ in rows)
    assert packing.pack(empty).count() == 0


@pytest.mark.parametrize("seed", range(4))
def test_windows_hold_everything_once(seed):
    rng = random.Random(seed)
    sizes = [rng.randint(1, 2047) for _ in range(rng.choice([1, 7, 300]))]
    found = packing.windows(sizes)
    seen = sorted((i, a, b) for w in found for i, a, b in w)
    at = {}
    for i, a, b in seen:
        assert a == at.get(i, 0) and b > a
        at[i] = b
    assert [at[i] for i in range(len(sizes))] == sizes
    loads = [sum(b - a for _, a, b in w) for w in found]
    assert max(loads) <= 2048 and len(found) <= -(-sum(sizes) // 2048) * 1.01 + 1


def test_differencing_is_near_equal():
    rng = random.Random(1)
    sizes = [rng.randint(1, 500) for _ in range(400)]
    loads = [sum(sizes[i] for i in s) for s in packing.differencing(sizes, 20)]
    assert sum(loads) == sum(sizes) and len(loads) == 20 and max(loads) - min(loads) < 20


def test_patched_blocks_round_trip():
    rng = np.random.default_rng(3)
    for n in (0, 1, 127, 128, 129, 5000):
        values = rng.integers(0, 200, n)
        values[rng.random(n) < 0.05] = 2**32 - 1
        stream = token_file.Stream(token_file.encode_stream(values.astype(np.uint32)))
        assert stream.read().tolist() == values.tolist()
        assert stream.read(n // 3, n // 2 + 1).tolist() == values[n // 3 : n // 2 + 1].tolist()


def test_token_file(docs, rows, empty):
    found = token_file.write_and_read(docs).toPandas().sort_values("start")
    order = sorted(((-1 if i is None else i), t or "") for i, t, _ in rows)
    start = 0
    for p, (i, t) in zip(found.itertuples(), order, strict=True):
        ids = ids_of(t, 2)
        assert (p.start, p.n_tokens, p.ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes())) and (p.doc_id == i or i == -1)
        start += len(ids)
    assert token_file.write_and_read(empty).count() == 0


def test_language(docs, empty, rows):
    found = {r["doc_id"]: r for r in language_id.identify(docs).collect()}
    for i, text, lang in rows:
        if text is None or not any(c.isalpha() for c in text):
            assert found[i]["lang_pred"] == "und" and found[i]["score"] == 0
        elif lang and i is not None:
            assert found[i]["lang_pred"] == lang
    assert found[7]["held_out"] == (zlib.crc32(b"7") % 4 == 2)
    assert language_id.identify(empty).count() == 0
    assert {r["lang_pred"] for r in language_id.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    kept = language_id.keep_identified(docs)
    assert kept.columns == docs.columns and kept.count() == len(rows) - 3


def test_quality(spark, docs, labels, empty, rows):
    found = quality.classify(docs, labels).toPandas()
    assert len(found) == len(rows) and found.score.between(0, 1).all() and (found.predicted == (found.score >= 0.3)).all()
    known = found[found.doc_id < 80]
    assert (known.predicted == known.doc_id % 2).mean() > 0.9
    assert quality.classify(empty, labels).count() == 0
    assert quality.classify(docs, labels.limit(0)).count() == len(rows)


def settled(p, n, target, most):
    """Rates of the least squares by plain projected gradient, one document at a time, until nothing moves."""
    total, r = (n[:, None] * p).sum(axis=0), np.ones(len(p))
    for _ in range(200_000):
        new = np.clip(r - p @ (((r * n) @ p - target) / total), 0, most)
        if np.abs(new - r).max() < 1e-9:
            break
        r = new
    return r


@pytest.mark.parametrize("held", [50_000, 3])
@pytest.mark.parametrize("change", [(0.5, 0.6), (0.05, 1.7), (3.0, 0.2)])
def test_rates_equal_brute_force_least_squares(docs, labels, monkeypatch, held, change):
    monkeypatch.setattr(mixing, "CELLS_PER_TASK", held)  # the second way goes over the posteriors by tasks
    domains = mixing.classifier(docs, labels)
    narrow = mixing.members(docs, domains).cache()
    rows = narrow.collect()
    p, n = np.array([r["p"] for r in rows]), np.array([float(r["tokens"]) for r in rows])
    target = (n[:, None] * p).sum(axis=0) * np.linspace(*change, p.shape[1])
    plan = mixing.solve(narrow, domains, target)
    rate = plan.rates(p)
    best = settled(p, n, target, mixing.MOST_RATE)
    error = lambda r: ((((r * n) @ p - target) ** 2) / (n @ p)).sum()
    assert ((rate >= 0) & (rate <= mixing.MOST_RATE)).all() and rate.max() > 1 or change == (0.5, 0.6)
    assert np.abs((rate * n) @ p - (best * n) @ p).max() <= 0.01 * target.max()
    assert error(rate) <= error(best) + 1e-4 * target.sum()
    assert np.allclose(plan.attained, (rate * n) @ p)


def test_mixing(docs, labels, empty, rows):
    exact = mixing.rates(docs, labels, tokenizer=tokens.default_path()).toPandas()
    sizes = {(i, len(ids_of(t, 1)) - 1) for i, t, _ in rows if i is not None}
    assert {(int(r.doc_id), r.tokens) for r in exact.itertuples() if r.doc_id == r.doc_id} == sizes
    found = mixing.rates(docs, labels).toPandas()
    assert len(found) == len(rows) and found.rate.between(0, mixing.MOST_RATE).all() and (found["copies"] - found.rate).abs().max() < 1
    sizes = {(i, sum(-(-len(w) // mixing.PIECE) for w in (t or "").split())) for i, t, _ in rows if i is not None}
    assert {(int(r.doc_id), r.tokens) for r in found.itertuples() if r.doc_id == r.doc_id} == sizes
    totals = np.stack(found.posterior) * (found.rate * found.tokens).to_numpy()[:, None]
    assert np.allclose(totals.sum(axis=0), found.attained_tokens[0]) and found.residual[0] <= mixing.TOLERANCE
    target = np.array(found.target_tokens[0])
    assert (np.abs(found.attained_tokens[0] - target) <= 0.01 * target).all()
    kept = mixing.mix(docs, labels)
    assert kept.columns == docs.columns and kept.count() == found["copies"].sum()
    assert mixing.mix(empty, labels).count() == 0
    assert mixing.mix(docs, labels.limit(0)).count() == len(rows)


def plain_spans(text):
    found = [(m.start(), "email", m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    found += [(m.start(), "ip", m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    return found


def test_personal_data(spark, docs, empty, rows):
    found = {r["doc_id"]: r for r in pii.find(docs).collect()}
    text = dict((i, t) for i, t, _ in rows)[106]
    one = found[106]
    assert (one["n_email"], one["n_ip"], one["n_card"], one["n_phone"]) == (1, 1, 1, 1)
    spans = [s.split(":") for s in one["spans"].split(",")]
    assert {(int(a), k, int(b)) for k, a, b in spans if k in ("email", "ip")} == set(plain_spans(text))
    assert one["base_sha256"] == hashlib.sha256(one["spans"].encode()).hexdigest()
    assert found[102]["spans"] == "" and found[102]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    assert pii.find(empty).count() == 0
    clean = {r["doc_id"]: r["text"] for r in pii.redact(docs).collect()}
    assert "jo.doe" not in clean[106] and "[EMAIL]" in clean[106] and clean[102] is None and clean[7] == dict((i, t) for i, t, _ in rows)[7]
    assert pii.redact(docs).columns == docs.columns


@pytest.mark.parametrize("pairs", [100_000, 0])
def test_terms_that_reveal_an_entity(spark, monkeypatch, pairs):
    monkeypatch.setattr(pii, "BROADCAST_PAIRS", pairs)
    near = [(i, f"{prose('en', 8, i)} call zorbl {prose('en', 4, 50 + i)} at boss@corp.example.com {prose('en', 8, 99 + i)}") for i in range(5)]
    far = [(100 + i, prose("en", 40, 500 + i)) for i in range(60)]
    table = spark.createDataFrame(near + far, "doc_id long, text string")
    found = {r["doc_id"]: r["spans"] for r in pii.find(table).collect()}
    for i, text in near:
        at = text.index("zorbl")
        assert re.search(rf"term(_removed)?:{at}:{at + 5}", found[i])
    assert not any(found[100 + i] for i in range(60))


def test_warc(spark):
    pages = [(5, "http://a/1", "x" * 200), (3, None, "x" * 200), (9, "http://a/2\r\nX: y", "x" * 200), (1, "u", "short"), (2, "u", "short"), (4, "u", None), (7, "u", "é" * 150)]
    df = spark.createDataFrame([(*p, "q") for p in pages], "page_id long, url string, html string, digest string")
    found = {r["page_id"]: r for r in warc.archive(df, keep_record=True).collect()}
    assert found[3]["record_type"] == "response" and found[5]["refers_to"] == found[9]["refers_to"] == 3 and found[2]["record_type"] == "response"
    for i, _, html in pages:
        raw = (html or "").encode()
        assert found[i]["payload_bytes"] == len(raw) and found[i]["payload_digest"] == hashlib.sha256(raw).hexdigest()
    assert bytes(found[7]["record"]).endswith("é".encode() * 150 + b"\r\n\r\n")
    assert warc.archive(df.limit(0)).count() == 0


def test_media(spark, docs, rows, empty):
    found = {}
    for r in media.store_and_read(docs).collect():
        found.setdefault(r["doc_id"], []).append(r)
    assert sum(map(len, found.values())) == len(rows)
    for i, text, _ in rows:
        raw = (text or "").encode()
        payload = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        for r in found[i]:
            assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    assert media.store_and_read(empty).count() == 0


def test_media_store_keeps_chunks_once(spark):
    shared = prose("en", 3000, 1)
    df = spark.createDataFrame([(i, prose("en", 1500, 10 + i) + shared + prose("fr", 900, 20 + i)) for i in range(6)], "doc_id long, text string")
    stored = media.store(df, media.manifests(df)).collect()
    lists = {bytes(r["content"]): media.entries(bytes(r["list"])) for r in stored}
    kept = sum(len(lists[bytes(r["content"])][0]) - len(r["foreign"]) for r in stored)
    assert kept == len({d for digests, _ in lists.values() for d in digests}) < sum(len(digests) for digests, _ in lists.values())
    back = media.read(spark.createDataFrame(stored, media.STORE), keep_payload=True).collect()
    assert {bytes(r["payload"]).rstrip(b"\0").decode() for r in back} == {r["text"] for r in df.collect()}
    # what is said of the media is said of the bytes in the store: the list, then its chunks wherever they are kept
    held = {}
    for r in stored:
        digests, lengths = lists[bytes(r["content"])]
        own, at = bytes(r["own"]), 0
        for k, (d, n) in enumerate(zip(digests, lengths)):
            if k not in r["foreign"]:
                held[d], at = own[at : at + n], at + n
    raw = {bytes(r["content"]): bytes(r["list"]) + b"".join(held[d] for d in lists[bytes(r["content"])][0]) for r in stored}
    for r in back:
        media_bytes = raw[bytes(r["content"])]
        assert (r["media_bytes"], bytes(r["media_sha256"])) == (len(media_bytes), hashlib.sha256(media_bytes).digest())


def plain_fingerprint(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    shingles = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] if len(words) >= 3 else [" ".join(words)] if words else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(docs, rows, empty):
    found = simhash.near_duplicates(docs).collect()
    assert len(found) == len(rows)
    prints = {(i, t): plain_fingerprint(t) for i, t, _ in rows}
    got = {r["doc_id"]: r for r in found}
    for i, t, _ in rows:
        assert got[i]["fingerprint"] == f"{prints[i, t]:016x}"
    flat = list(prints.items())
    root = list(range(len(flat)))
    for a in range(len(flat)):
        for b in range(a):
            if (flat[a][1] ^ flat[b][1]).bit_count() <= 2:
                root = [root[b] if r == root[a] else r for r in root]
    for n, ((i, _), _) in enumerate(flat):
        assert got[i]["component_id"] == min((flat[m][0][0] for m in range(len(flat)) if root[m] == root[n] and flat[m][0][0] is not None), default=None)
    assert simhash.near_duplicates(empty).count() == 0


@pytest.mark.parametrize("heavy", [1000, 8])
def test_gray_index_finds_all_close_pairs(spark, monkeypatch, heavy):
    monkeypatch.setattr(simhash, "HEAVY", heavy)
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    codes = [base]
    for _ in range(6):
        codes.append(rng.choice(base, 60) ^ (np.uint64(1) << rng.integers(0, 64, 60, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 60, dtype=np.uint64)))
    codes = np.unique(np.concatenate(codes))
    df = spark.createDataFrame([(int(c),) for c in codes.view(np.int64)], "fp long")
    roots = {r["node"]: r["root"] for r in components.components(simhash.links(df)).collect()}
    root = np.arange(len(codes))
    for i in range(len(codes)):
        for j in np.flatnonzero(np.bitwise_count(codes[:i] ^ codes[i]) <= 2):
            root[root == root[i]] = root[j]
    label = [roots.get(int(c), int(c)) for c in codes.view(np.int64)]
    assert len(set(zip(label, root))) == len(set(label)) == len(set(root))


def test_deduplicate(spark, docs, rows, empty):
    kept = simhash.deduplicate(docs)
    assert kept.columns == docs.columns and simhash.deduplicate(empty).count() == 0
    ids = [r["doc_id"] for r in kept.collect()]
    assert 3 in ids and 100 not in ids and 101 not in ids and len(ids) == len(set(ids))
    text = prose("en", 300, 77).split()
    near = [" ".join(text[:k] + ["other"] + text[k + 1 :]) for k in (50, 150, 250)]
    table = spark.createDataFrame([(9, " ".join(text)), *((20 + n, t) for n, t in enumerate(near)), (50, prose("fr", 300, 78))], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in simhash.deduplicate(table).collect()) == [9, 50]


@pytest.mark.parametrize("seed,held", [(0, 500_000), (1, 0), (2, 0)])
def test_components(spark, monkeypatch, seed, held):
    monkeypatch.setattr(components, "TASK_LINKS", held)  # settled by one task, or in rounds
    rng = random.Random(seed)
    edges = [(rng.randint(0, 150), rng.randint(0, 150)) for _ in range(90)] + [(i, i + 1) for i in range(200, 260)] + [(300, 300 + i) for i in range(80)]
    root = {n: n for e in edges for n in e}
    for _ in range(200):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    found = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges + [(None, 1), (7, 7)], "a long, b long")).collect()}
    assert {n: found.get(n, n) for n in root} == root
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


@pytest.mark.parametrize("block", [1024, 16])
def test_vectors(spark, monkeypatch, block):
    monkeypatch.setattr(vectors, "BLOCK", block)
    monkeypatch.setattr(vectors, "LEAF", 60)
    rng = np.random.default_rng(4)
    x = rng.standard_normal((400, 32))
    x[100:160] = x[0] + 0.05 * rng.standard_normal((60, 32))
    x[200:230] = x[1]
    table = [(i, v.astype(np.float32).tolist(), 1) for i, v in enumerate(x)] + [(500, None, 1), (501, [0.0] * 32, 1), (502, [float("nan")] * 32, 1), (503, [None] * 32, 1), (504, [1.0, 2.0], 1), (505, [2.0, 4.0], 1)]
    found = {r["vec_id"]: r for r in vectors.near_duplicates(spark.createDataFrame(table, "vec_id long, embedding array<float>, node int")).collect()}
    assert len(found) == len(table)
    u = np.array([t[1] for t in table[:400]], dtype=np.float64)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    link = u @ u.T >= 0.9
    np.fill_diagonal(link, False)
    n = np.array([found[i]["n_links"] for i in range(400)])
    assert (n <= link.sum(axis=1)).all() and n.sum() >= 0.9 * link.sum()
    assert found[215]["component_id"] == 1 and found[130]["component_id"] == 0 and found[0]["kept"] and not found[130]["kept"]
    assert all(found[i]["n_links"] == 0 and found[i]["component_id"] == i for i in (500, 501, 502, 503))
    assert found[505]["component_id"] == 504 and found[504]["n_links"] == 1
    assert vectors.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_pipeline_stages(spark, tmp_path, docs, labels):
    import corpus_pipeline

    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    at, counts = spark.read.parquet(f"{tmp_path}/documents.parquet"), []
    for n, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, at, str(tmp_path))
        assert n == len(corpus_pipeline.STAGES) - 1 or out.columns == docs.columns
        out.write.parquet(f"{tmp_path}/{n}")
        at = spark.read.parquet(f"{tmp_path}/{n}")
        counts.append(at.count())
    assert counts[0] == docs.count() - 3 and counts[1] < counts[0] and counts[2] == counts[1] and counts[3] <= counts[2]
    assert at.groupBy("sequence_id").agg(F.sum("length").alias("n")).filter("n > 2048").isEmpty()
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == counts[-1]


@pytest.mark.parametrize("heavy", [1000, 6])
def test_similar_links_all_that_meet(spark, monkeypatch, heavy):
    """Groups equal those of all pairs that agree on a draw, also where draws are heavy."""
    monkeypatch.setattr(simhash, "HEAVY", heavy)
    monkeypatch.setattr(simhash, "PIVOTS", 2)
    monkeypatch.setattr(simhash, "BANDS", 6)
    monkeypatch.setattr(simhash, "BAND_BITS", 4)
    rng = random.Random(11)
    table = []
    for family in range(4):
        base = prose("en", 120, 1000 + family).split()
        for copy in range(9):
            words = list(base)
            for _ in range(copy):
                words[rng.randrange(len(words))] = f"w{rng.randrange(10**6)}"
            table.append((len(table), " ".join(words)))
    rows, roots = simhash.similar(spark.createDataFrame(table, "doc_id long, text string"))
    name = {r["doc_id"]: r["fp"] for r in rows.collect()}
    root = {r["node"]: r["root"] for r in roots.collect()}
    codes = {name[i]: simhash.wide_fingerprint(t.encode(), 5) for i, t in table}
    bits = {f: np.unpackbits(c.view(np.uint8), bitorder="little") for f, c in codes.items()}
    group = {f: f for f in codes}
    for a in codes:
        for b in codes:
            if (bits[a] != bits[b]).sum() <= simhash.WIDE_DISTANCE and any((bits[a][d] == bits[b][d]).all() for d in simhash._bands()):
                low, high = sorted((group[a], group[b]))
                group = {f: low if g == high else g for f, g in group.items()}
    least = {}
    for f, g in group.items():
        least[g] = min(f, least.get(g, f))
    assert {f: root.get(f, f) for f in codes} == {f: least[g] for f, g in group.items()}
    assert len(set(group.values())) < len(codes)


@pytest.mark.parametrize("heavy", [1000, 6])
def test_near_copies_equal_brute_force(spark, monkeypatch, heavy):
    """Pairs at 0.80 to 0.85 are joined, pairs just below 0.8 are not: groups equal those of the shingle sets."""
    monkeypatch.setattr(simhash, "HEAVY", heavy)
    monkeypatch.setattr(simhash, "PIVOTS", 2)
    rng = random.Random(12)
    sets, table = {}, []

    def add(words):
        sets[len(table)] = {tuple(words[k : k + 5]) for k in range(len(words) - 4)}
        table.append((len(table), " ".join(words)))

    for _ in range(60):  # pairs on both sides of the threshold
        base = [f"a{rng.randrange(10**6)}" for _ in range(154)]
        add(base)
        cut = rng.choice([28, 29, 30, 31, 32, 33, 34, 36])  # 150 shingles shared but for those at the end: 0.8 at 30
        add(base[: len(base) - cut])
    for _ in range(3):  # families in chains
        base = [f"b{rng.randrange(10**6)}" for _ in range(120)]
        for changed in (0, 0, 1, 1, 2, 2, 3, 4, 6):
            words = list(base)
            for _ in range(changed):
                words[rng.randrange(len(words))] = f"c{rng.randrange(10**6)}"
            add(words)
    group = {i: i for i in sets}
    for a in sets:
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                low, high = sorted((group[a], group[b]))
                group = {i: low if g == high else g for i, g in group.items()}
    kept = simhash.deduplicate(spark.createDataFrame(table, "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(group.values()))
    assert 60 < len(set(group.values())) < len(table) - 20


def test_copies_do_not_hide_a_term(spark):
    """A term that occurs only beside its entity reveals it entirely, however often its documents are copied."""
    near = [f"{prose('en', 8, i)} zorbl {prose('en', 2, 50 + i)} boss@corp.example.com {prose('en', 8, 99 + i)}" for i in range(4)]
    far = [prose("en", 40, 500 + i) for i in range(60)]
    texts = [*near * 80, *far, None, ""]
    table = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert pii.distinct_texts(table).count() == 65
    found = {(r["entity"], r["term"]): r["disclosure"] for r in pii.disclosures(table).collect()}
    assert found["email:boss@corp.example.com", "zorbl"] == pytest.approx(1.0)


def test_fixed_wording_counts_in_every_text(spark):
    """A name always right beside its address reveals it, though the wording never changes; one copied text alone does not."""
    near = [f"{prose('en', 8, i)} please contact zorbl at boss@corp.example.com for details {prose('en', 8, 99 + i)}" for i in range(9)]
    copied = [f"{prose('en', 8, 300)} please contact quux at other@corp.example.com for details {prose('en', 8, 301)}"] * 9
    far = [f"{prose('en', 40, 500 + i)} please contact at for details" for i in range(60)]
    table = spark.createDataFrame(list(enumerate([*near, *copied, *far])), "doc_id long, text string")
    found = {r["doc_id"]: r["spans"] for r in pii.find(table).collect()}
    at = near[0].index("zorbl")
    assert re.search(rf"term(_removed)?:{at}:{at + 5}", found[0])
    assert "term" not in found[9] and not found[18]
