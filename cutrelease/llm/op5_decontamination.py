"""Benchmark decontamination as a prefix-filtered containment join.

A benchmark item's windows are runs of 13 words (a shorter item is one window). A document contains a window only if
it contains each of its words, so with words ordered by their count over all documents a prefix of one word, the
rarest, is enough to join on: an inverted index leads from that word to the offsets it has in windows. Length and
position bounds drop starts outside the document, and an exact lookup of the run of words verifies the rest.

The index is broadcast if the benchmark's texts are INDEX_BYTES together at most. A larger benchmark stays a table:
documents and items give each of their windows a name, those of documents whose rarest word is none of an item's window
are left out (by a filter of fixed size), and names are joined, with the words themselves as the last check. Null and empty
texts have no words. Rows repeat as in the input, ids and texts alike; rows of one doc_id and other texts are apart.
Items of null id mark words as hit but are in no list; rows of one item_id count as one item. Without documents there are
no rows, and without items nothing is contaminated.
"""

from __future__ import annotations

import hashlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import hashing as H
from .base import MemberFilter, bounded, checkpointed, map_texts, read_table, tidied

WINDOW = 13
INDEX_BYTES = 1 << 20
#: Words are put in order by the counts of so many buckets of their hashes where items are joined.
BUCKETS = 1 << 17
SCHEMA = "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean"

#: A-Z become a-z, ASCII other than letters and digits separates words, all else is part of one.
TO_WORDS = bytes(b + 32 if 65 <= b <= 90 else b if b > 127 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(TO_WORDS).split() if text else []


def windows_of(words: list[bytes], window: int = WINDOW) -> list[tuple[bytes, ...]]:
    if not words:
        return []
    return [tuple(words[i : i + window]) for i in range(max(1, len(words) - window + 1))]


class WindowIndex:
    """Rarest word of each window -> (offset, length) at which windows hold it; run of words -> items."""

    def __init__(self, items: list[tuple[object, str | None]], counts: dict[bytes, int]):
        self.items: dict[bytes, set] = {}
        places: dict[bytes, set[tuple[int, int]]] = {}
        for item, text in items:
            for run in windows_of(words_of(text)):
                first = min(range(len(run)), key=lambda k: (counts.get(run[k], 0), run[k], k))
                places.setdefault(run[first], set()).add((first, len(run)))
                self.items.setdefault(b" ".join(run), set()).add(item)
        self.places = {w: sorted(p) for w, p in places.items()}
        self.keys = frozenset(self.places)

    def search(self, words: list[bytes]) -> tuple[set[int], set]:
        """Positions hit, and items whose windows occur."""
        hit: set[int] = set()
        found: set = set()
        if self.keys.isdisjoint(words):
            return hit, found
        n = len(words)
        for at, word in enumerate(words):
            for offset, length in self.places.get(word, ()):
                start = at - offset
                if start < 0 or start + length > n:
                    continue
                items = self.items.get(b" ".join(words[start : start + length]))
                if items is not None:
                    hit.update(range(start, start + length))
                    found |= items
        return hit, found


def listed(items: set) -> list[str]:
    return sorted(str(i) for i in items if i is not None)


def verdict(n_words: int, n_hit: int) -> bool:
    return n_hit > 0 and 20 * n_hit >= n_words


def word_counts(docs: DataFrame, vocabulary) -> DataFrame:
    """Occurrences over all documents of the words in a broadcast vocabulary."""

    def count(batches):
        total: Counter = Counter()
        known = vocabulary.value
        for batch in batches:
            for text in batch.column(0).to_pylist():
                words = words_of(text)
                if not known.isdisjoint(words):
                    total.update(w for w in words if w in known)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.binary()), pa.array(list(total.values()), pa.int64())], names=["word", "n"])

    return docs.select("text").mapInArrow(tidied(count), "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def window_index(docs: DataFrame, items: DataFrame):
    """Broadcast index of one block of items."""
    sc = docs.sparkSession.sparkContext
    rows = [(r[0], r[1]) for r in items.collect()]
    vocabulary = sc.broadcast(frozenset(w for _, t in rows for w in words_of(t)))
    counts = {bytes(r[0]): r[1] for r in word_counts(docs, vocabulary).collect()} if vocabulary.value else {}
    return sc.broadcast(WindowIndex(rows, counts))


def is_small(benchmark: DataFrame, index_bytes: int) -> bool:
    return (benchmark.agg(F.sum(F.octet_length("text"))).first()[0] or 0) <= index_bytes


def contamination(docs: DataFrame, benchmark: DataFrame, index_bytes: int | None = None) -> DataFrame:
    """One row for each document: words, hit words, items found and the verdict."""
    if not is_small(benchmark, INDEX_BYTES if index_bytes is None else index_bytes):
        return _by_join(docs, benchmark).drop("text_key")
    index = window_index(docs, benchmark.select("item_id", "text"))

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            rows = []
            for text in batch.column("text").to_pylist():
                words = words_of(text)
                hit, found = index.value.search(words)
                names = listed(found)
                rows.append((len(words), len(hit), len(names), hashlib.sha256(",".join(names).encode()).hexdigest(), verdict(len(words), len(hit))))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
            return {"doc_id": batch.column("doc_id")} | dict(zip(("n_words", "n_hit", "n_items", "items_sha256", "contaminated"), map(list, columns), strict=True))

        return work

    return map_texts(docs, ["doc_id", "text"], SCHEMA, make)


class Words:
    """Words of many texts: their hashes, owners and bytes."""

    def __init__(self, texts: pa.Array):
        raw, ends = H.joined(texts)
        self.raw = raw.to_pybytes().translate(TO_WORDS)
        self.hashes, self.starts, self.ends = H.words(self.raw)
        counts = np.diff(np.concatenate(([0], np.searchsorted(self.starts, ends))))
        self.owner, self.first, self.counts = np.repeat(np.arange(len(ends)), counts), np.cumsum(counts) - counts, counts

    def order(self, ranks: np.ndarray) -> np.ndarray:
        """A number for each word, lower for rarer buckets, that names the word too."""
        return (ranks[bucket(self.hashes)].astype(np.uint64) << np.uint64(47)) | (self.hashes >> np.uint64(17))

    def runs(self, n: int) -> np.ndarray:
        """Where runs of n words of one text begin."""
        at = np.arange(max(0, len(self.hashes) - n + 1))
        return at[self.owner[at] == self.owner[at + n - 1]] if len(at) else at

    def text(self, at: int, n: int) -> bytes:
        return b" ".join(self.raw[self.starts[at] : self.ends[at + n - 1]].split())


def bucket(hashes: np.ndarray) -> np.ndarray:
    return (H.mix(hashes, 61) & np.uint64(BUCKETS - 1)).astype(np.int64)


def bucket_ranks(docs: DataFrame) -> np.ndarray:
    """Place of each bucket by the occurrences of its words over all documents, the rarest first."""

    def count(batches):
        total = np.zeros(BUCKETS, dtype=np.int64)
        for batch in batches:
            for part in bounded(batch, "text"):
                total += np.bincount(bucket(Words(part.column(0)).hashes), minlength=BUCKETS)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["bucket", "n"])

    rows = docs.select("text").mapInArrow(tidied(count), "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    counts, ranks = np.zeros(BUCKETS, dtype=np.int64), np.empty(BUCKETS, dtype=np.int64)
    counts[rows.column("bucket").to_numpy()] = rows.column("n").to_numpy()
    ranks[np.argsort(counts, kind="stable")] = np.arange(BUCKETS)
    return ranks


RUN = "n int, window long, anchor long, run binary"


def windows_table(texts: DataFrame, ranks, ids: list[str], schema: str, lengths=None, anchors=None) -> DataFrame:
    """The columns `ids` and each window of the texts, by its length, name, rarest word and words, with its place. Of items:
    runs of WINDOW words, or all words of a shorter one. Of documents: runs of the lengths that items have, if a window of
    an item has the same rarest word."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            words = Words(batch.column("text"))
            order = words.order(ranks.value)
            out = {k: [] for k in ("text", "at", "n", "window", "anchor")}
            for n in lengths if lengths is not None else range(1, WINDOW + 1):
                at = words.runs(n)
                if lengths is None and n < WINDOW:
                    at = at[words.counts[words.owner[at]] == n]
                if not len(at):
                    continue
                anchor = sliding(order, n, np.minimum)[at]
                if anchors is not None:
                    some = anchors.value.may_hold(anchor)
                    at, anchor = at[some], anchor[some]
                for key, values in (("text", words.owner[at]), ("at", at), ("n", np.full(len(at), n)), ("window", H.signed(H.sequence(words.hashes, n)[at])), ("anchor", H.signed(anchor))):
                    out[key].append(values)
            text, at, n, window, anchor = (np.concatenate(v) if v else np.zeros(0, np.int64) for v in out.values())
            runs = [words.text(a, k) for a, k in zip(at.tolist(), n.tolist(), strict=True)]
            owner = pa.array(text)
            return {c: batch.column(c).take(owner) for c in ids} | {"start": at - words.first[text], "n": n, "window": window, "anchor": anchor, "run": runs}

        return work

    return map_texts(texts, [*ids, "text"], f"{schema}, start int, {RUN}", make)


def sliding(values: np.ndarray, width: int, best) -> np.ndarray:
    out = values[: len(values) - width + 1]
    for k in range(1, width):
        out = best(out, values[k : len(values) - width + 1 + k])
    return out


def covered(places) -> Column:
    """Number of places that sorted (start, n) runs cover."""
    start = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("sum"))

    def more(a, x):
        end = F.greatest(a["end"], x["start"] + x["n"])
        return F.struct(end.alias("end"), (a["sum"] + end - F.greatest(a["end"], x["start"])).alias("sum"))

    return F.aggregate(places, start, more)["sum"]


def joined_hits(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """f_id, f_key (hash of the text), n_hit and items of each document that holds a window."""
    sc = docs.sparkSession.sparkContext
    ranks = sc.broadcast(bucket_ranks(docs))
    names = dict(benchmark.dtypes)
    items = checkpointed(windows_table(benchmark, ranks, ["item_id"], f"item_id {names['item_id']}").drop("start"))
    lengths = sorted(r[0] for r in items.select("n").distinct().collect())
    anchors = sc.broadcast(MemberFilter.of(items.select("anchor")))
    keyed = docs.select(F.col("doc_id").alias("f_id"), "text", F.xxhash64("text").alias("f_key"))
    found = windows_table(keyed, ranks, ["f_id", "f_key"], "f_id long, f_key long", lengths, anchors)
    runs = items.select("n", "window", "run").distinct()
    hits = checkpointed(found.join(runs, ["n", "window", "run"]))
    places = hits.groupBy("f_id", "f_key").agg(covered(F.array_sort(F.collect_set(F.struct("start", "n")))).alias("n_hit"))
    held = hits.select("f_id", "f_key", "n", "window", "run").distinct().join(items.select("n", "window", "run", F.col("item_id").cast("string").alias("item")).where("item_id is not null").distinct(), ["n", "window", "run"])
    lists = held.groupBy(F.col("f_id").alias("g_id"), F.col("f_key").alias("g_key")).agg(F.array_sort(F.collect_set("item")).alias("items"))
    return places.join(lists, F.col("f_id").eqNullSafe(F.col("g_id")) & F.col("f_key").eqNullSafe(F.col("g_key")), "left").drop("g_id", "g_key")


def _by_join(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    def make():
        return lambda batch: {"doc_id": batch.column("doc_id"), "text_key": batch.column("text_key"), "n_words": Words(batch.column("text")).counts}

    keyed = docs.select("doc_id", "text", F.xxhash64("text").alias("text_key"))
    counted = map_texts(keyed, ["doc_id", "text", "text_key"], "doc_id long, text_key long, n_words long", make)
    joined = counted.join(joined_hits(docs, benchmark), F.col("doc_id").eqNullSafe(F.col("f_id")) & (F.col("text_key") == F.col("f_key")), "left")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    items = F.coalesce("items", F.array().cast("array<string>"))
    return joined.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size(items).cast("long").alias("n_items"), F.sha2(F.array_join(items, ","), 256).alias("items_sha256"),
        ((n_hit > 0) & (20 * n_hit >= F.col("n_words"))).alias("contaminated"), "text_key",
    )


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def stage_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that are not contaminated, by one pass over them where the index is small, else by the join."""
    benchmark = read_table(spark, sf_dir, "benchmark")
    if not is_small(benchmark, INDEX_BYTES):
        bad = _by_join(docs, benchmark).where("contaminated").select(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key")).distinct()
        return docs.join(bad, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.xxhash64("text") == F.col("__key")), "left_anti")
    index = window_index(docs, benchmark.select("item_id", "text"))

    def keep(batches):
        for batch in batches:
            kept = []
            for text in batch.column("text").to_pylist():
                words = words_of(text)
                kept.append(not verdict(len(words), len(index.value.search(words)[0])))
            yield batch.filter(pa.array(kept, pa.bool_()))

    return docs.mapInArrow(tidied(keep), docs.schema)


UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SQL = rf"""
with d as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from documents
), b as (
  select item_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from benchmark
), runs as (
  select distinct item_id, least(13, len(w)) n, array_to_string(w[i:i + least(13, len(w)) - 1], ' ') run
  from (select item_id, w, unnest(range(1, greatest(1, len(w) - 12) + 1)) i from b where len(w) > 0)
), sizes as (select distinct n from runs), starts as (
  select doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') run
  from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) i from d, sizes where len(w) >= n)
), found as (
  select s.doc_id, s.i, s.n, r.item_id from starts s join runs r on s.n = r.n and s.run = r.run
), hits as (
  select doc_id, count(distinct p) n_hit from (select doc_id, unnest(range(i, i + n)) p from found) group by doc_id
), items as (
  select doc_id, count(*) n_items, sha256(string_agg(k, ',' order by k)) s from (select distinct doc_id, cast(item_id as varchar) k from found) group by doc_id
)
select d.doc_id, cast(len(w) as bigint) n_words, cast(coalesce(n_hit, 0) as bigint) n_hit, cast(coalesce(n_items, 0) as bigint) n_items,
       coalesce(s, sha256('')) items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(w) contaminated
from d left join hits using (doc_id) left join items using (doc_id)
"""
