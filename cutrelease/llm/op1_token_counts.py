"""Token counts by rank-synchronous merging.

The distinct pre-tokens of a batch lie behind each other in one flat symbol array. In each round every sequence finds
its lowest-rank adjacent pair, and all sequences merge theirs at once; finished sequences leave the array. The number
of symbols that survive is the token count of a pre-token.

Empty and null texts have 0 tokens. Special strings inside a text count as one token each, as the library's default
has them. No text is truncated.
"""

from __future__ import annotations

import json
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .base import map_texts, read_table

#: Tokens above which a document does not fit one context.
LIMIT = 2048
#: Pre-tokens whose count a worker remembers; the memory is emptied when full.
REMEMBERED = 400_000
NO_RANK = np.int64(1) << 60

#: Texts of these characters only are split here; the library's own splitter takes all others.
SIMPLE = re.compile(r"[\t\n\r\x20-\x7eÀ-ÖØ-öø-įı-ƺ]*")
SIMPLE_SPLIT = re.compile(r"'(?:s|t|re|ve|m|ll|d)|[a-zÀ-ÖØ-öø-ƺ]+|[0-9]|[!-/:-@\[-`{-~]+")


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return [chr(b) if b in set(plain) else chr(256 + rest.index(b)) for b in range(256)]


class MergeTable:
    """Byte symbols and ranked merges of a vocabulary file, as sorted arrays."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        vocab, suffix = model["vocab"], model.get("end_of_word_suffix") or ""
        letters = byte_letters()
        self.inner = np.array([vocab[c] for c in letters], dtype=np.int64)
        self.final = np.array([vocab[c + suffix] for c in letters], dtype=np.int64)
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.width = np.int64(max(vocab.values()) + 1)
        keys = np.array([vocab[a] * int(self.width) + vocab[b] for a, b in pairs], dtype=np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks = keys[order], order.astype(np.int64)
        self.merged = np.array([vocab[a + b] for a, b in pairs], dtype=np.int64)

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left * self.width + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], NO_RANK)

    def count(self, pretokens: list[bytes]) -> np.ndarray:
        """Tokens of each (non-empty) pre-token."""
        sizes = np.fromiter(map(len, pretokens), dtype=np.int64, count=len(pretokens))
        raw = np.frombuffer(b"".join(pretokens), dtype=np.uint8)
        ends = np.cumsum(sizes)
        symbols = self.inner[raw]
        symbols[ends - 1] = self.final[raw[ends - 1]]
        owner = np.repeat(np.arange(len(sizes)), sizes)
        counts = sizes.copy()
        ranks = self._all_ranks(symbols, owner)
        while len(symbols):
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            lengths = np.diff(np.r_[starts, len(owner)])
            lowest = np.minimum.reduceat(ranks, starts)
            counts[owner[starts]] = lengths
            going = np.repeat(lowest < NO_RANK, lengths)
            hit = going & (ranks == np.repeat(lowest, lengths))
            at = np.flatnonzero(hit)
            if not len(at):
                break
            # in a run such as "aaa" the leftmost pair merges and the overlapping next one does not
            head = np.r_[True, at[1:] != at[:-1] + 1]
            within = np.arange(len(at)) - np.repeat(np.flatnonzero(head), np.diff(np.r_[np.flatnonzero(head), len(at)]))
            at = at[within % 2 == 0]
            symbols[at] = self.merged[ranks[at]]
            stale = np.zeros(len(symbols), dtype=bool)
            stale[at] = True
            stale[np.maximum(at - 1, 0)] = True
            going[at + 1] = False
            symbols, owner, ranks, stale = symbols[going], owner[going], ranks[going], stale[going]
            again = np.flatnonzero(stale)
            if len(again):
                ranks[again] = self._ranks_at(symbols, owner, again)
        return counts

    def _all_ranks(self, symbols, owner):
        return self._ranks_at(symbols, owner, np.arange(len(symbols)))

    def _ranks_at(self, symbols, owner, at):
        nxt = np.minimum(at + 1, len(symbols) - 1)
        inside = (nxt != at) & (owner[nxt] == owner[at])
        return np.where(inside, self.rank(symbols[at], symbols[nxt]), NO_RANK)


class TokenCounter:
    """Counts tokens of whole texts under one vocabulary file."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.table = MergeTable(path)
        library = Tokenizer.from_file(path)
        self.normalizer, self.pre_tokenizer = library.normalizer, library.pre_tokenizer
        special = [t.content for t in library.get_added_tokens_decoder().values()]
        self.special = re.compile("|".join(map(re.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.from_letter = {ord(c): b for b, c in enumerate(byte_letters())}
        self.known: dict[str | bytes, int] = {}

    def _split(self, text: str) -> list:
        if SIMPLE.fullmatch(text):
            return SIMPLE_SPLIT.findall(text.lower())
        pieces = self.pre_tokenizer.pre_tokenize_str(self.normalizer.normalize_str(text))
        return [bytes(map(self.from_letter.__getitem__, map(ord, s))) for s, _ in pieces]

    def counts(self, texts: list[str | None]) -> list[int]:
        out = []
        for start in range(0, len(texts), 256):
            out += self._some(texts[start : start + 256])
        return out

    def _some(self, texts):
        split, extra, new = [], [], set()
        for text in texts:
            parts, n = [text or ""], 0
            if self.special and text and "<|" in text:
                parts = self.special.split(text)
                n = len(parts) - 1
            words = self._split(parts[0]) if len(parts) == 1 else [w for p in parts for w in self._split(p)]
            split.append(words)
            extra.append(n)
            new.update(words)
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = [w for w in new if w not in self.known]
        if new:
            for i in range(0, len(new), 50_000):
                some = new[i : i + 50_000]
                raw = [w if isinstance(w, bytes) else w.encode("utf-8", "surrogatepass") for w in some]
                self.known.update(zip(some, self.table.count(raw).tolist(), strict=True))
        get = self.known.__getitem__
        return [n + sum(map(get, words)) for n, words in zip(extra, split, strict=True)]


_COUNTERS: dict[str, TokenCounter] = {}


def counter(name: str) -> TokenCounter:
    """One counter for each vocabulary and Python worker."""
    if name not in _COUNTERS:
        from cutrelease import _tokenizer_assets

        _COUNTERS[name] = TokenCounter(_tokenizer_assets.path(name) if "/" not in name else name)
    return _COUNTERS[name]


def count_tokens(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every document. Repeated rows give repeated rows; a null doc_id stays."""

    def make():
        count = counter(vocabulary)

        def work(batch: pa.RecordBatch) -> dict:
            texts = batch.column("text").to_pylist()
            tokens = count.counts(texts)
            return {"doc_id": batch.column("doc_id"), "n_bytes": [len(t.encode()) if t else 0 for t in texts], "n_tokens": tokens, "over_limit": [n > limit for n in tokens]}

        return work

    return map_texts(docs, ["doc_id", "text"], "doc_id long, n_bytes long, n_tokens long, over_limit boolean", make)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(read_table(spark, sf_dir, "documents"))
