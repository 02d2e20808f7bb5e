"""Token ids of whole texts by a public tokenizer file, with a bounded cache of words.

Texts are cut at ASCII white space, which the tokenizer drops and never joins across, so the ids
of a text are those of its words in order. Distinct words of a slice are encoded once, after
ASCII letters are lowered and a full stop or the like behind a Latin letter is set apart: the
tokenizer does both itself, so no id changes and fewer distinct words remain. Slices with the
opening of a special token are left as they are.
"""

from __future__ import annotations

import functools
import os
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Words of lower-case Latin letters alone: one piece each, in normal form already.
PLAIN = re.compile("[a-z\u00df-\u00f6\u00f8-\u00ff]+")
#: Such words are encoded together, so many at a time.
PLAIN_WORDS = 500
WORD_END = "</w>"


@functools.cache
def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in byte-level vocabularies: itself where it prints."""
    out = {b: chr(b) for span in ((0x21, 0x7E), (0xA1, 0xAC), (0xAE, 0xFF)) for b in range(span[0], span[1] + 1)}
    rest = [b for b in range(256) if b not in out]
    return out | {b: chr(256 + n) for n, b in enumerate(rest)} | {0x20: " "}


#: Used between words that are encoded together; a word that holds it is encoded alone.
SEPARATOR = "<|startoftext|>"
CACHE_WORDS = 350_000
CACHE_WORD_CHARS = 64
#: Bytes of text in which distinct words are looked up together.
SLICE_BYTES = 4 << 20
SET_APART = "([A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff])([.,!?;:|]+)"


def default_path() -> str:
    from levelrules import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> "WordEncoder":
    """The worker's encoder for this file: its cache outlives a task."""
    return WordEncoder(path)


class WordEncoder:
    """Ids of texts for a ``tokenizers`` file that drops white space; one per Python worker task."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.separator = self.tokenizer.token_to_id(SEPARATOR)
        # the same model over words that are already lowered, cut and written as byte letters
        self.words = Tokenizer.from_file(path)
        self.words.normalizer = normalizers.Sequence([])
        self.words.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        vocab = self.tokenizer.get_vocab()
        self.ends_word = np.zeros(max(vocab.values()) + 1, bool)
        self.ends_word[[i for token, i in vocab.items() if token.endswith(WORD_END)]] = True
        self.byte_words = bool(self.ends_word.any())
        self.clear()

    def clear(self) -> None:
        self.slot: dict[str, int] = {}
        self.starts = np.zeros(1024, np.int64)
        self.counts = np.zeros(1024, np.int64)
        self.flat = np.zeros(1 << 14, np.uint32)
        self.used = 0

    def _store(self, words: list[str], ids: np.ndarray, counts: np.ndarray) -> None:
        n, m = len(self.slot), len(words)
        while n + m > len(self.starts):
            self.starts = np.concatenate([self.starts, np.zeros_like(self.starts)])
            self.counts = np.concatenate([self.counts, np.zeros_like(self.counts)])
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.counts[n : n + m] = counts
        self.starts[n : n + m] = self.used + np.cumsum(counts) - counts
        self.used += len(ids)
        self.slot.update(zip(words, range(n, n + m)))

    def _learn(self, words: list[str]) -> None:
        plain, rest = [], []
        for w in words:
            (plain if self.byte_words and PLAIN.fullmatch(w) else rest).append(w)
        parts = [plain[a : a + PLAIN_WORDS] for a in range(0, len(plain), PLAIN_WORDS)]
        letters = [" ".join(part).encode().decode("latin-1").translate(byte_letters()) for part in parts]
        for part, found in zip(parts, self.words.encode_batch_fast(letters, add_special_tokens=False)):
            ids = np.array(found.ids, np.uint32)
            ends = np.flatnonzero(self.ends_word[ids])
            self._store(part, ids, np.diff(ends, prepend=-1))
        plain = [w for w in rest if SEPARATOR not in w and len(w) <= CACHE_WORD_CHARS]
        parts = [plain[a : a + PLAIN_WORDS] for a in range(0, len(plain), PLAIN_WORDS)]
        joined = [SEPARATOR + SEPARATOR.join(part) for part in parts]
        for part, found in zip(parts, self.tokenizer.encode_batch_fast(joined, add_special_tokens=False)):
            ids = np.array(found.ids, np.uint32)
            marks = np.flatnonzero(ids == self.separator)
            self._store(part, ids[ids != self.separator], np.diff(np.append(marks, len(ids))) - 1)
        alone = [w for w in rest if SEPARATOR in w or len(w) > CACHE_WORD_CHARS]
        for w, found in zip(alone, self.tokenizer.encode_batch_fast(alone, add_special_tokens=False)):
            self._store([w], np.array(found.ids, np.uint32), np.array([len(found.ids)]))

    def _words(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The slot of every word of the texts, and where each text's words begin and end."""
        if len(self.slot) > CACHE_WORDS or self.used > 4 * CACHE_WORDS:
            self.clear()
        if not pc.any(pc.match_substring(texts, "<|")).as_py():
            texts = pc.replace_substring_regex(pc.ascii_lower(texts), SET_APART, r"\1 \2")
        words = pc.ascii_split_whitespace(texts)
        ends = np.asarray(words.offsets).astype(np.int64)
        coded = words.flatten().dictionary_encode()
        unique = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        slots = list(map(self.slot.get, unique))
        if new := [i for i, slot in enumerate(slots) if slot is None]:
            self._learn([unique[i] for i in new])
            for i in new:
                slots[i] = self.slot[unique[i]]
        index = np.array(slots, np.int64)[np.asarray(coded.indices)] if slots else np.zeros(0, np.int64)
        return index, ends - ends[0]

    def sizes(self, texts: pa.Array) -> np.ndarray:
        """Number of ids of each text."""
        index, ends = self._words(texts)
        return np.diff(np.concatenate([[0], np.cumsum(self.counts[index])])[ends])

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end, and ``len(texts) + 1`` offsets."""
        index, ends = self._words(texts)
        counts = self.counts[index]
        before = np.concatenate([[0], np.cumsum(counts)])
        at = np.repeat(self.starts[index] - before[:-1], counts) + np.arange(before[-1])
        return self.flat[at], before[ends]


def with_end(ids: np.ndarray, offsets: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """The ids with ``end_id`` after each document."""
    n = len(offsets) - 1
    out = np.full(len(ids) + n, end_id, np.uint32)
    keep = np.ones(len(out), bool)
    ends = offsets + np.arange(n + 1)
    keep[ends[1:] - 1] = False
    out[keep] = ids
    return out, ends
