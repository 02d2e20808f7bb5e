"""Personal data: patterns, and terms of the corpus that reveal the entities found.

Base spans are the leftmost non-overlapping matches of four patterns (see ``base_spans``). Each
distinct value found (an address, a number) is a protected entity. The corpus then tells how strongly
a nearby term reveals it: over all distinct texts, with N of them, a term t in n_t of them and an entity
e in n_e, in n_te of which t is within ``WINDOW`` words of it,

    disclosure(t, e) = ln(N n_te / (n_t n_e)) / ln(N / n_e)     (1: t gives e away entirely)

All four count texts, so copies of a document cancel while one fixed wording in different texts counts in
each; a pair needs n_te of ``support``. In a document that holds e, every occurrence of a term whose
disclosure is at least ``generalise_at`` is a span of kind ``term`` (generalised when texts are
rewritten), at least ``remove_at`` of kind ``term_removed``; base spans always stay as they are.

Defined results: null text counts as empty and has no spans; repeated rows get equal results, and copies
of a text count once; spans that start together are in the order of the kinds; of two disclosures of a
term in one document the larger counts; a very long text is scanned whole, in time in proportion to it,
and is the only one in memory; empty tables give no rows; further columns are ignored, whatever their
names (``redact`` keeps all columns of its input).
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, materialise, small_batches, text_batches, text_only, texts_of

# The patterns of the base kinds, in the order that breaks ties. They are written so that
# a run of characters is scanned a fixed number of times however long it is: an address is looked for
# from its @ outwards, and a number is tried at the first digit of its run alone.
KINDS = ("email", "ip", "card", "phone")
LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
IP = re.compile(r"[0-9](?<![0-9]{2})[0-9]*+\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9]++(?:[\x20-][0-9]++)*+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
CARD_DIGITS = range(14, 20)
PHONE_DIGITS = range(10, 16)

WORD = re.compile(r"[^\W\d_]{3,}")
WINDOW = 10
SUPPORT = 3
GENERALISE_AT = 0.7
REMOVE_AT = 0.95
#: Pairs of entity and term that a broadcast may hold; beyond it they are joined.
BROADCAST_PAIRS = 100_000
RISKY = "risky_terms"
#: Distinct terms that a task counts before it hands them on.
TERMS_HELD = 200_000


def _luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d)
        if i % 2:
            n = n * 2 - 9 if n > 4 else n * 2
        total += n
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost non-overlapping addresses. The part before an @ reaches back to the last @ or match at most."""
    least, at = 0, text.find("@")
    while at >= 0:
        start = least + len(text[least:at].rstrip(LOCAL))
        domain = DOMAIN.match(text, at + 1) if start < at else None
        if domain:
            yield start, domain.end()
        least = domain.end() if domain else at + 1
        at = text.find("@", least)


def _in_byte(part: str) -> bool:
    """A number of at most 255, with any number of zeros before it."""
    digits = part.lstrip("0")
    return len(digits) < 3 or len(digits) == 3 and digits <= "255"


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the base kinds by start, then kind as listed; code points, end exclusive.

    Time is in proportion to the text, whatever it holds.
    """
    found = [(a, b, 0) for a, b in _emails(text)]
    found += [(m.start(), m.end(), 1) for m in IP.finditer(text) if all(map(_in_byte, m[0].split(".")))]
    for m in CARD.finditer(text):
        if CARD_DIGITS[0] <= m.end() - m.start() < 2 * CARD_DIGITS[-1]:
            digits = m[0].replace(" ", "").replace("-", "")
            if len(digits) in CARD_DIGITS and _luhn(digits):
                found.append((m.start(), m.end(), 2))
    if "+" in text:
        found += [(m.start(), m.end(), 3) for m in PHONE.finditer(text) if sum(map(m[0].count, "0123456789")) in PHONE_DIGITS]
    return [(a, b, KINDS[k]) for a, b, k in sorted(found, key=lambda s: (s[0], s[2], s[1]))]


def entity(text: str, span: tuple[int, int, str]) -> str:
    """The protected entity of a span: its kind and its value in one writing."""
    value = text[span[0] : span[1]]
    return f"{span[2]}:{value.lower() if span[2] in ('email', 'ip') else re.sub('[^0-9]', '', value)}"


def _may_match(texts: pa.Array) -> np.ndarray:
    """Texts that can hold a base span at all: others are not searched."""
    return np.asarray(pc.match_substring_regex(texts, "[0-9@]"))


def entity_terms(docs: DataFrame) -> DataFrame:
    """``entity, context, term``: the terms near each base span; the context is the hash of its text.

    The empty term is near every span.
    """
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, texts in text_batches(batches):
            out = set()
            for i in np.flatnonzero(_may_match(texts)).tolist():
                text = texts[i].as_py()
                if not (spans := base_spans(text)):
                    continue
                context = xxhash.xxh64_intdigest(text.encode()) - (1 << 63)
                near = [(m.start(), m.end(), m[0].lower()) for m in WORD.finditer(text)]
                starts = [n[0] for n in near]
                for span in spans:
                    at = int(np.searchsorted(starts, span[0]))
                    after = int(np.searchsorted(starts, span[1]))
                    before, behind = near[max(0, at - WINDOW) : at], near[after : after + WINDOW]
                    key = entity(text, span)
                    out |= {(key, context, w) for w in ("", *(w for _, _, w in before + behind))}
            rows = sorted(out)
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], t) for j, t in enumerate((pa.string(), pa.int64(), pa.string()))], ["entity", "context", "term"])

    return text_only(docs).mapInArrow(run, "entity string, context long, term string")


def distinct_texts(docs: DataFrame) -> DataFrame:
    """``text``, each once (null is empty); only texts whose hash occurs again are exchanged whole."""
    texts = text_only(docs).select(F.coalesce("text", F.lit("")).alias("text")).withColumn("text_hash", F.xxhash64("text"))
    again = texts.groupBy("text_hash").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("text_hash")
    again = materialise(again, "repeated_texts")
    once = texts.join(again, "text_hash", "left_anti").select("text")
    return once.unionByName(texts.join(again, "text_hash", "left_semi").select("text").distinct())


def document_counts(docs: DataFrame) -> DataFrame:
    """``term, n``: in how many documents each term occurs (rows to be summed), and the number of documents as the empty term."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, int] = defaultdict(int)

        def out():
            batch = pa.RecordBatch.from_arrays([pa.array(held.keys(), pa.string()), pa.array(held.values(), pa.int64())], ["term", "n"])
            held.clear()
            return batch

        for rows, texts in text_batches(batches):
            held[""] += len(rows)
            found = pc.split_pattern_regex(pc.utf8_lower(texts), r"[^\p{L}]+")
            coded = found.flatten().dictionary_encode()
            ends = np.asarray(found.offsets).astype(np.int64)
            of = np.repeat(np.arange(len(rows), dtype=np.int64), np.diff(ends))
            once = np.unique(of << 32 | np.asarray(coded.indices))
            counts = np.bincount(once & 0xFFFFFFFF, minlength=len(coded.dictionary))
            for term, n in zip(coded.dictionary.to_pylist(), counts.tolist()):
                if len(term) >= 3:
                    held[term] += n
            if len(held) > TERMS_HELD:
                yield out()
        yield out()

    return text_only(docs).mapInArrow(run, "term string, n long")


def disclosures(docs: DataFrame, support: int = SUPPORT, generalise_at: float = GENERALISE_AT) -> DataFrame | None:
    """``entity, term, disclosure`` of the pairs at or over the threshold; None if no pair has the support."""
    seen = entity_terms(docs).distinct()
    held = materialise(seen.groupBy("entity", "term").agg(F.count(F.lit(1)).alias("n_te")), "entity_counts")
    pairs = held.filter((F.col("term") != "") & (F.col("n_te") >= support))
    if pairs.isEmpty():
        return None
    entities = held.filter("term = ''").select("entity", F.col("n_te").alias("n_e"))
    terms = pairs.select("term").distinct().unionByName(docs.sparkSession.range(1).select(F.lit("").alias("term")))
    counts = document_counts(distinct_texts(docs)).join(terms, "term", "left_semi").groupBy("term").agg(F.sum("n").alias("n_t"))
    counts = materialise(counts, "term_counts")
    total = counts.filter("term = ''").agg(F.sum("n_t")).first()[0]
    scored = pairs.join(counts, "term").join(entities, "entity").withColumn(
        "disclosure", F.log(F.lit(float(total)) * F.col("n_te") / (F.col("n_t") * F.col("n_e"))) / F.log(F.greatest(F.lit(float(total)) / F.col("n_e"), F.lit(1.0 + 1e-9)))
    )
    return materialise(scored.filter(F.col("disclosure") >= generalise_at).select("entity", "term", "disclosure"), "disclosures")


def _merged(spans: list[tuple[int, int, str]]) -> tuple[list[int], list[int]]:
    """Starts and ends of the disjoint stretches that spans in order of start cover."""
    starts, ends = [], []
    for a, b, _ in spans:
        if ends and a <= ends[-1]:
            ends[-1] = max(ends[-1], b)
        else:
            starts.append(a)
            ends.append(b)
    return starts, ends


def _all_spans(text: str, risky: dict[str, dict[str, float]], remove_at: float) -> tuple[list, list]:
    base = base_spans(text)
    levels: dict[str, float] = {}
    for span in base:
        for term, level in risky.get(entity(text, span), {}).items():
            levels[term] = max(level, levels.get(term, 0.0))
    if not levels:
        return base, base
    starts, ends = _merged(base)
    extra = []
    for m in WORD.finditer(text):
        level = levels.get(m[0].lower())
        if level is not None:
            before = bisect_left(starts, m.end()) - 1  # the last covered stretch that begins before the word ends
            if before < 0 or ends[before] <= m.start():
                extra.append((m.start(), m.end(), "term_removed" if level >= remove_at else "term"))
    order = {k: i for i, k in enumerate((*KINDS, "term", "term_removed"))}
    return base, sorted(base + extra, key=lambda s: (s[0], order[s[2]], s[1]))


def written(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def rewritten(text: str, spans: list[tuple[int, int, str]]) -> str:
    """The text with each span replaced by its kind, a removed term by nothing; overlaps are merged."""
    out, at = [], 0
    for a, b, kind in spans:
        if a >= at:
            out += [text[at:a], "" if kind == "term_removed" else f"[{kind.upper()}]"]
        at = max(at, b)
    return "".join(out) + text[at:]


def _with_risky(docs: DataFrame, found: DataFrame | None) -> tuple[DataFrame, dict]:
    """Pairs to broadcast, or docs with the terms of each row joined to them as a last column."""
    name, key = fresh(docs, RISKY), fresh(docs, "text_key")
    empty = docs.withColumn(name, F.lit(None).cast("array<struct<entity:string,term:string,disclosure:double>>"))
    if found is None:
        return empty, {}
    if found.count() <= BROADCAST_PAIRS:
        risky: dict[str, dict[str, float]] = defaultdict(dict)
        for row in found.collect():  # at most BROADCAST_PAIRS
            risky[row["entity"]][row["term"]] = row["disclosure"]
        return empty, dict(risky)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, texts in text_batches(batches):
            rows = set()
            for i in np.flatnonzero(_may_match(texts)).tolist():
                text = texts[i].as_py()
                key = hashlib.sha256(text.encode()).hexdigest()
                rows |= {(key, entity(text, s)) for s in base_spans(text)}
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in sorted(rows)], pa.string()) for j in range(2)], ["held_key", "entity"])

    held = text_only(docs).mapInArrow(run, "held_key string, entity string").distinct().join(found, "entity")
    held = held.groupBy(F.col("held_key").alias(key)).agg(F.collect_list(F.struct("entity", "term", "disclosure")).alias(name))  # of one text: bounded by it
    keyed = docs.withColumn(key, F.sha2(F.col("text").cast("string").cast("binary"), 256))
    return keyed.join(held, key, "left").drop(key), {}


def _apply(docs: DataFrame, found: DataFrame | None, remove_at: float, schema: str, make) -> DataFrame:
    ready, risky = _with_risky(docs, found)
    shared = docs.sparkSession.sparkContext.broadcast(risky)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches):
            yield make(rows, texts, shared.value, remove_at)

    return ready.mapInArrow(run, schema)


def _row_risky(rows: pa.RecordBatch, i: int, shared: dict) -> dict:
    own = rows.column(rows.num_columns - 1)[i].as_py()  # the column that _with_risky adds
    if not own:
        return shared
    out: dict[str, dict[str, float]] = defaultdict(dict)
    for x in own:
        out[x["entity"]][x["term"]] = x["disclosure"]
    return out


def find(docs: DataFrame, support: int = SUPPORT, generalise_at: float = GENERALISE_AT, remove_at: float = REMOVE_AT) -> DataFrame:
    """``doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans`` for every row."""
    nothing = hashlib.sha256(b"").hexdigest()
    names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"]

    def make(rows, texts, shared, remove_at):
        n = len(rows)
        counts, digests, spans = np.zeros((len(KINDS), n), np.int64), [nothing] * n, [""] * n
        for i in np.flatnonzero(_may_match(texts)).tolist():
            base, every = _all_spans(texts[i].as_py(), _row_risky(rows, i, shared), remove_at)
            if base:
                for _, _, kind in base:
                    counts[KINDS.index(kind), i] += 1
                digests[i], spans[i] = hashlib.sha256(written(base).encode()).hexdigest(), written(every)
        return pa.RecordBatch.from_arrays([rows.column("doc_id"), *map(pa.array, counts), pa.array(digests), pa.array(spans)], names)

    source = text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id")
    schema = "doc_id long, " + ", ".join(f"n_{k} long" for k in KINDS) + ", base_sha256 string, spans string"
    return _apply(source, disclosures(docs, support, generalise_at), remove_at, schema, make)


def redact(docs: DataFrame, support: int = SUPPORT, generalise_at: float = GENERALISE_AT, remove_at: float = REMOVE_AT) -> DataFrame:
    """``docs`` with every span of ``text`` rewritten; its other columns and its null texts stay."""
    names = docs.columns
    types = docs.schema["text"].dataType.simpleString()
    if types != "string":
        docs = docs.withColumn("text", F.col("text").cast("string"))

    def make(rows, texts, shared, remove_at):
        kept = rows.column("text").to_pylist()
        for i in np.flatnonzero(_may_match(texts)).tolist():
            _, every = _all_spans(kept[i] or "", _row_risky(rows, i, shared), remove_at)
            if every:
                kept[i] = rewritten(kept[i], every)
        return pa.RecordBatch.from_arrays([pa.array(kept, pa.string()) if c == "text" else rows.column(c) for c in names], names)

    return _apply(docs, disclosures(docs, support, generalise_at), remove_at, docs.schema, make)
