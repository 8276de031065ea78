"""Passages that repeat across documents, by windows at sparse suffixes.

Texts are word sequences (runs of other than \\x20 and \\x09-\\x0D, A-Z lower-cased). A position is retained if its
GRAM words hash lowest among SPAN neighbouring positions, which the words alone decide: two documents that share
MIN_WORDS words or more retain the same place among the first SPAN of them. A window of MIN_WORDS words is a candidate
if the suffix from its retained position begins, as far as any shared passage goes on from there, like one of another
text. Candidates are matched by a 64-bit hash of the whole window, so all of them meet whatever stands around them; the
windows held by two documents or more are the spans. A window brings one row a batch to the exchange that finds those,
with its two least documents; frequent windows are dealt to PARTS keys when their places are looked up.

Documents of the same words are one class with one holder; where a class has several, its whole text repeats.

The result has a row for each document with a repeated passage and none for the others: doc_id, n_words, spans
(start:end in words, end exclusive, merged), n_repeated, partner (the least other doc_id that shares a span; of a class
of several, its least or last doc_id). Shorter texts, null texts and null doc_ids have none. A passage repeated only
within one document is none.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import hashing as H
from .base import MemberFilter, checkpointed, join_hot, map_groups, map_texts, read_table, tidied

MIN_WORDS, GRAM, SPAN = 50, 15, 36
#: Words that a passage has left at least from its first retained position.
SURE = MIN_WORDS - SPAN + 1


def sliding(values: np.ndarray, width: int, best) -> np.ndarray:
    """best (np.minimum or np.maximum) over each run of `width` values."""
    reach = 1
    while 2 * reach <= width:
        values = best(values[: len(values) - reach], values[reach:])
        reach *= 2
    if reach < width:
        values = best(values[: len(values) - (width - reach)], values[width - reach :])
    return values


def retained(words: np.ndarray) -> np.ndarray:
    """Content-selected positions of a word sequence that leave SURE words."""
    if len(words) < MIN_WORDS:
        return np.zeros(0, dtype=np.int64)
    grams = H.mix(H.sequence(words, GRAM), 51)
    lowest = sliding(grams, SPAN, np.minimum)
    edge = np.zeros(SPAN - 1, dtype=np.uint64)
    chosen = np.flatnonzero(sliding(np.concatenate((edge, lowest, edge)), SPAN, np.maximum) == grams)
    return chosen[chosen + SURE <= len(words)]


def text_names(sequences_: list[np.ndarray]) -> list[list[int]]:
    """128 bits that name each word sequence."""
    out = [[], []]
    for words in sequences_:
        for k, salt in enumerate((52, 53)):
            with np.errstate(over="ignore"):
                place = H.mix(np.arange(len(words), dtype=np.uint64), salt)
                out[k].append(int(H.signed(H.mix(words ^ place, salt).sum(keepdims=True))[0]) if len(words) else 0)
    return out


def classes_of(docs: DataFrame) -> DataFrame:
    def make():
        def work(batch: pa.RecordBatch) -> dict:
            words = H.sequences(batch.column("text"))
            a, b = text_names(words)
            return {"doc_id": batch.column("doc_id"), "n_words": [len(w) for w in words], "name_a": a, "name_b": b}

        return work

    return map_texts(docs.where("doc_id is not null"), ["doc_id", "text"], "doc_id long, n_words long, name_a long, name_b long", make).where(F.col("n_words") >= MIN_WORDS)


def beginnings(docs: DataFrame) -> DataFrame:
    """Hash of the first SURE words of each retained suffix, with the name of its text; a pair once a batch."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            words = H.sequences(batch.column("text"))
            names = text_names(words)[0]
            first, name = [], []
            for w, n in zip(words, names, strict=True):
                at = retained(w)
                if len(at):
                    found = np.unique(H.sequence(w, SURE)[at])
                    first.append(found)
                    name.append(np.full(len(found), n, dtype=np.int64))
            pairs = np.unique(np.stack((H.signed(np.concatenate(first)), np.concatenate(name))), axis=1) if first else np.zeros((2, 0), np.int64)
            return {"first": pairs[0], "name": pairs[1]}

        return work

    return map_texts(docs, ["text"], "first long, name long", make)


WINDOW = "window long, doc_id long, start int"
SHARED = "window long, low long, second long, n long"
#: A window of more occurrences than this is dealt to PARTS keys, so that no task joins all of its rows.
OFTEN, PARTS = 512, 64


def candidates(sequences_: list[np.ndarray], repeated: MemberFilter) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hash, text, start) of the windows of MIN_WORDS words whose retained position may begin like another text's."""
    long = [k for k, w in enumerate(sequences_) if len(w) >= MIN_WORDS]
    if not long:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    flat = np.concatenate([sequences_[k] for k in long])
    sizes = np.array([len(sequences_[k]) for k in long])
    owner = np.repeat(np.arange(len(long)), sizes)
    first = H.sequence(flat, SURE)
    grams = H.mix(H.sequence(flat, GRAM), 51)
    lowest = sliding(grams, SPAN, np.minimum)
    edge = np.zeros(SPAN - 1, dtype=np.uint64)
    chosen = np.flatnonzero(sliding(np.concatenate((edge, lowest, edge)), SPAN, np.maximum) == grams)
    some = np.full(len(grams), np.iinfo(np.uint64).max, dtype=np.uint64)
    chosen = chosen[repeated.may_hold(first[chosen])]
    some[chosen] = grams[chosen]
    start = np.flatnonzero((sliding(some, SPAN, np.minimum) == lowest) & (owner[: len(lowest)] == owner[MIN_WORDS - 1 :]))
    place = start - (np.cumsum(sizes) - sizes)[owner[start]]
    return H.sequence(flat, MIN_WORDS)[start], np.array(long)[owner[start]], place


def held_twice(window: np.ndarray, doc: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(window, least doc, next doc, occurrences) of each window; without a next doc the least stands for it."""
    order = np.lexsort((doc, window))
    window, doc, n = window[order], doc[order], n[order]
    new = np.concatenate(([True], window[1:] != window[:-1]))
    at = np.flatnonzero(new)
    other = np.flatnonzero(doc != np.repeat(doc[at], np.diff(np.concatenate((at, [len(doc)])))))
    group = np.cumsum(new)[other] - 1
    second = doc[at].copy()
    once = np.concatenate(([True], group[1:] != group[:-1])) if len(group) else np.zeros(0, bool)
    second[group[once]] = doc[other[once]]
    return window[at], doc[at], second, np.add.reduceat(n, at)


def windows(docs: DataFrame, holders, repeated, shared=None, hot=None) -> DataFrame:
    """Candidate windows of holders. Without `shared`, as SHARED, what a batch holds of each; with it, as WINDOW and the
    key `part`, all places of those that may be shared."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            batch = batch.filter(pa.array(holders.value.may_hold(batch.column("doc_id").to_numpy(zero_copy_only=False).view(np.uint64))))
            window, text, start = candidates(H.sequences(batch.column("text")), repeated.value)
            doc = batch.column("doc_id").to_numpy(zero_copy_only=False)[text]
            if shared is None:
                if not len(window):
                    return dict.fromkeys(("window", "low", "second", "n"), np.zeros(0, np.int64))
                return dict(zip(("window", "low", "second", "n"), held_twice(H.signed(window), doc, np.ones(len(doc), np.int64)), strict=True))
            some = shared.value.may_hold(window)
            window, doc, start = H.signed(window[some]), doc[some], start[some]
            part = np.where(np.isin(window, hot.value), H.mix(doc.view(np.uint64), 54) % np.uint64(PARTS), np.uint64(0))
            return {"window": window, "doc_id": doc, "start": start.astype(np.int32), "part": part.astype(np.int32)}

        return work

    return map_texts(docs.where("doc_id is not null"), ["doc_id", "text"], SHARED if shared is None else WINDOW + ", part int", make)


def shared_windows(partial: DataFrame) -> DataFrame:
    """Windows of two documents or more, with the two least: a row a batch and window comes in, whatever the documents."""

    def run(batches):
        held = None

        def rows(window, low, second, n, last):
            """Of all windows but the last, which may go on in the next batch; of all at the end."""
            nonlocal held
            keep = np.concatenate((low, second))
            w, a, b, total = held_twice(np.concatenate((window, window)), keep, np.concatenate((n, np.zeros(len(n), np.int64))))
            if not last:
                held = (w[-1:], a[-1:], b[-1:], total[-1:])
                w, a, b, total = w[:-1], a[:-1], b[:-1], total[:-1]
            some = a != b
            return pa.RecordBatch.from_arrays([pa.array(x[some]) for x in (w, a, b, total)], names=["window", "low", "second", "n"])

        for batch in batches:
            if batch.num_rows:
                new = [c.to_numpy() for c in batch.columns]
                yield rows(*(new if held is None else [np.concatenate(x) for x in zip(held, new, strict=True)]), False)
        if held is not None:
            yield rows(*held, True)

    return partial.repartition("window").sortWithinPartitions("window").mapInArrow(tidied(run), SHARED)


def merged(batch: pa.RecordBatch) -> list[tuple]:
    """One document's spans, overlapping ones joined."""
    start = np.sort(batch.column("start").to_numpy().astype(np.int64))
    new = np.concatenate(([True], start[1:] > start[:-1] + MIN_WORDS))
    starts, ends = start[new], start[np.concatenate((np.flatnonzero(new)[1:] - 1, [len(start) - 1]))] + MIN_WORDS
    text = ",".join(f"{a}:{b}" for a, b in zip(starts.tolist(), ends.tolist(), strict=True))
    return [(batch.column("doc_id")[0].as_py(), text, int((ends - starts).sum()), int(batch.column("partner").to_numpy().min()))]


def repeated_passages(docs: DataFrame) -> DataFrame:
    sc = docs.sparkSession.sparkContext
    named = checkpointed(classes_of(docs))
    classes = named.groupBy("name_a", "name_b").agg(F.min("doc_id").alias("holder"), F.max("doc_id").alias("last"), F.count(F.lit(1)).alias("rows"))
    often = beginnings(docs).groupBy("first").agg(F.min("name").alias("low"), F.max("name").alias("high")).where("low < high")
    holders, repeated = sc.broadcast(MemberFilter.of(classes.select("holder"))), sc.broadcast(MemberFilter.of(often.select("first")))
    shared = checkpointed(shared_windows(windows(docs, holders, repeated)))
    hot = np.array([r[0] for r in shared.where(F.col("n") > OFTEN).select("window").collect()], dtype=np.int64)
    places = windows(docs, holders, repeated, sc.broadcast(MemberFilter.of(shared.select("window"))), sc.broadcast(hot))
    parts = F.when(F.col("n") > OFTEN, F.sequence(F.lit(0), F.lit(PARTS - 1))).otherwise(F.array(F.lit(0)))
    found = places.join(shared.select("window", "low", "second", F.explode(parts).alias("part")), ["window", "part"])
    found = found.select("doc_id", "start", F.when(F.col("doc_id") == F.col("low"), F.col("second")).otherwise(F.col("low")).alias("partner"))
    partial = map_groups(found, "doc_id", "doc_id long, spans string, n_repeated long, partner long", merged, least=1)
    several = checkpointed(classes.where("holder < last"))
    whole = join_hot(named, several, ["name_a", "name_b"], F.col("rows"), named.count())
    whole = whole.select("doc_id", "n_words", F.concat(F.lit("0:"), F.col("n_words").cast("string")).alias("spans"), F.col("n_words").alias("n_repeated"), F.when(F.col("doc_id") == F.col("holder"), F.col("last")).otherwise(F.col("holder")).alias("partner"))
    others = partial.join(whole.select("doc_id"), "doc_id", "left_anti").join(named.select("doc_id", "n_words").dropDuplicates(["doc_id"]), "doc_id")
    return whole.dropDuplicates(["doc_id"]).unionByName(others.select("doc_id", "n_words", "spans", "n_repeated", "partner"))


def op3_sparse_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_passages(read_table(spark, sf_dir, "documents"))
