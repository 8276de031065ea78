"""Language-model scoring by masked pseudo-likelihood.

Tokens are words (runs of other than \\x20 and \\x09-\\x0D, A-Z lower-cased). The vocabulary is made from the counts of
all words of all documents: frequent ones have an id each, as many as words of LEAST occurrences ask for, up to
MOST_WIDTH ** 3; the others share SHARED ids by hash, and the log-probability of such a word is that of its id and
the word's own share of the id's occurrences in the corpus (an unseen word counts as one of one occurrence). A window
network sees the two words on either side of a masked one: position-wise embeddings are summed, squashed, and give the
token by three choices of one in `width`, down a tree of ids. It starts from the counts of the ids. All documents train
it, each token masked once, in shards that doc_ids decide: a shard's documents take stochastic steps in the order of
their doc_ids from one common start, and the weights are averaged by the tokens that each shard saw. So the result
doesn't depend on how rows are partitioned. A document's score is the sum of the log-probabilities of all its tokens,
each given both sides.

Counts of the KNOWN most frequent words go to all tasks; those of the rest are joined to the documents that hold them.

Null and empty texts have no tokens, a sum of 0 and a null mean. Rows repeat as in the input, and repeated rows train as
often as they come. Rows of null doc_id train in the shard of their text's hash. Words of equal count have ids by their
hash.
"""

from __future__ import annotations

import io

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import hashing as H
from .base import MemberFilter, bounded, checkpointed, map_texts, read_table, tidied

#: Choices at each of the three levels: from the first to MOST_WIDTH by the count of words of LEAST occurrences.
WIDTH, MOST_WIDTH, LEAST, SHARED = 10, 32, 5, 256
KNOWN = 1 << 18
DIMENSIONS, SIDE = 16, 2
BATCH, RATE, SEED = 1 << 15, 2.0, 9
#: Tokens of a shard, and tasks that train shards; the weights are averaged in so many parts.
SHARD_TOKENS, MOST_TASKS, PARTS = 4_000_000, 4096, 64


def word_counts(docs: DataFrame) -> DataFrame:
    """Occurrences of every word hash over all documents."""

    def count(batches):
        for batch in batches:
            for part in bounded(batch, "text"):
                word, n = np.unique(H.words(H.joined(part.column(0))[0])[0], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(H.signed(word)), pa.array(n.astype(np.int64))], names=["word", "n"])

    return docs.select("text").mapInArrow(tidied(count), "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))


class Vocabulary:
    """Word hashes with ids of their own, frequent ones first; ids are dealt to the tree's branches in turn, so branches
    weigh alike. `counts` are the occurrences under each id, `known` counts of frequent words without one, `rest` a frame
    of the other words that occur twice or more (not sent to tasks)."""

    def __init__(self, words: np.ndarray, width: int = WIDTH, counts: np.ndarray | None = None, known: tuple = ((), ()), rest: DataFrame | None = None):
        self.width, self.edge = width, width**3 - 1
        self.own = self.edge - SHARED
        self.counts = np.zeros(width**3, np.int64) if counts is None else counts
        self.tokens = int(self.counts.sum())
        self.words = Lookup(np.array(words, dtype=np.int64).view(np.uint64))
        self.known = Lookup(np.array(known[0], dtype=np.int64).view(np.uint64))
        self.log_counts = np.log(np.array(known[1], dtype=np.float64))
        self.log_totals = np.log(np.maximum(self.counts[self.own : self.edge].astype(np.float64), 1))
        self.rest = rest

    def __getstate__(self):
        return self.__dict__ | {"rest": None}

    @staticmethod
    def shared(words: np.ndarray) -> np.ndarray:
        return (H.mix(words, 31) % np.uint64(SHARED)).astype(np.int64)

    def ids(self, words: np.ndarray) -> np.ndarray:
        at = self.words.places(words)
        other = np.flatnonzero(at < 0)
        at[other] = self.own + self.shared(words[other])
        return at

    def shares(self, words: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Log of each word's share of its id, and whether its count is not known here, so that it counts as 1 yet."""
        out, unknown = np.zeros(len(words)), np.zeros(len(words), dtype=bool)
        some = np.flatnonzero(ids >= self.own)
        out[some] = -self.log_totals[ids[some] - self.own]
        at = self.known.places(words[some])
        here = at >= 0
        out[some[here]] += self.log_counts[at[here]]
        unknown[some[~here]] = True
        return out, unknown


class Lookup:
    """Places of 64-bit names in a list, by a table of open slots."""

    def __init__(self, names: np.ndarray):
        self.bits = max(4, int(4 * len(names)).bit_length())
        self.names = np.zeros(1 << self.bits, dtype=np.uint64)
        self.at = np.full(1 << self.bits, -1, dtype=np.int32)
        left, step = np.arange(len(names)), 0
        while len(left):
            slot = self.slots(names[left], step)
            free = self.at[slot] < 0
            self.at[slot[free]] = left[free]  # of several the last stays
            self.names[slot[free]] = names[left[free]]
            left, step = left[self.at[slot] != left], step + 1
        self.steps = step

    def slots(self, names: np.ndarray, step: int) -> np.ndarray:
        return (((names >> np.uint64(64 - self.bits)) + np.uint64(step)) & np.uint64((1 << self.bits) - 1)).astype(np.int64)

    def places(self, names: np.ndarray) -> np.ndarray:
        """-1 for names that are not in the list."""
        out = np.full(len(names), -1, dtype=np.int64)
        left = np.arange(len(names))
        for step in range(self.steps):
            slot = self.slots(names[left], step)
            at = self.at[slot]
            same = (self.names[slot] == names[left]) & (at >= 0)
            out[left[same]] = at[same]
            left = left[~same & (at >= 0)]
        return out


class WindowNetwork:
    NAMES = ("inner", "hidden_bias", "weights")

    def __init__(self, width: int = WIDTH, counts: np.ndarray | None = None, seed: int = SEED):
        """`counts` of the ids give the first biases: without its other weights the network tells what the counts do."""
        self.n = n = width
        dice = np.random.default_rng(seed)
        nodes = 1 + n + n * n  # the root, n below it, n * n below those
        self.inner = (dice.standard_normal((2 * SIDE, n**3, DIMENSIONS)) * 0.1).astype(np.float32)
        self.hidden_bias = np.zeros(DIMENSIONS, dtype=np.float32)
        # the last row of a node's weights has its biases
        self.weights = (dice.standard_normal((nodes, DIMENSIONS + 1, n)) * 0.1).astype(np.float32)
        self.weights[:, DIMENSIONS] = 0
        if counts is not None:
            tree = (counts + 0.01).reshape(n, n, n)  # id = (low * n + middle) * n + top
            for first, totals in ((0, tree.sum((0, 1))[None]), (1, tree.sum(0).T), (1 + n, tree.transpose(2, 1, 0).reshape(n * n, n))):
                self.weights[first : first + len(totals), DIMENSIONS] = np.log(totals) - np.log(totals.sum(1, keepdims=True))

    def vector(self) -> np.ndarray:
        return np.concatenate([getattr(self, n).ravel() for n in self.NAMES])

    def load(self, vector: np.ndarray) -> WindowNetwork:
        at = 0
        for n in self.NAMES:
            old = getattr(self, n)
            setattr(self, n, vector[at : at + old.size].reshape(old.shape).astype(np.float32))
            at += old.size
        return self

    def hidden(self, around: list[np.ndarray]) -> np.ndarray:
        """States, with a last column of ones for the biases."""
        out = np.ones((len(around[0]), DIMENSIONS + 1), dtype=np.float32)
        state = np.take(self.inner[0], around[0], axis=0)
        for k in range(1, 2 * SIDE):
            state += np.take(self.inner[k], around[k], axis=0)
        state += self.hidden_bias
        np.tanh(state, out=out[:, :DIMENSIONS])
        return out

    @staticmethod
    def choose(z: np.ndarray, choice: np.ndarray, lines: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Log-probability of the choices, and sums of the exponentials that z becomes."""
        if len(z) and (z.max() > 60 or z.min() < -60):  # else neither over- nor underflow is possible
            z -= z.max(1, keepdims=True)
        picked = z[lines, choice]
        np.exp(z, out=z)
        total = z @ np.ones(z.shape[1], dtype=np.float32)
        return picked - np.log(total), total

    def step(self, around: list[np.ndarray], target: np.ndarray, rate: float = 0.0) -> np.ndarray:
        """Log-probability of each target given the tokens around it; with a rate, also one step up its slope."""
        n, d = self.n, DIMENSIONS
        hidden, lines = self.hidden(around), np.arange(len(target))
        top, middle, low = target % n, target // n % n, target // (n * n)
        # one order of rows has those of each node together, at all levels
        order = np.argsort((top * n + middle).astype(np.uint16), kind="stable")
        rows, top, middle, low = np.take(hidden, order, axis=0), top[order], middle[order], low[order]
        log, slope = np.zeros(len(target), dtype=np.float32), np.zeros((len(target), d), dtype=np.float32) if rate else None
        z, back = np.empty((len(target), n), dtype=np.float32), np.empty((len(target), d), dtype=np.float32) if rate else None
        for node, choice in ((np.zeros_like(top), top), (1 + top, middle), (1 + n + top * n + middle, low)):
            starts = np.flatnonzero(np.concatenate(([len(node) > 0], node[1:] != node[:-1])))
            groups = list(zip(node[starts].tolist(), starts.tolist(), [*starts[1:].tolist(), len(node)], strict=False))
            for c, i, j in groups:
                np.matmul(rows[i:j], self.weights[c], out=z[i:j])
            more, total = self.choose(z, choice, lines)
            log += more
            if rate:
                # z becomes the slope of the choices
                z *= (-1 / total)[:, None]
                z[lines, choice] += 1
                for c, i, j in groups:
                    w = self.weights[c]
                    np.matmul(z[i:j], w[:d].T, out=back[i:j])
                    change = rows[i:j].T @ z[i:j]
                    change *= rate / max(64, j - i)
                    w += change
                slope += back
        out = np.empty(len(target))
        out[order] = log
        if rate:
            states = rows[:, :d]
            slope *= 1 - states * states
            self.hidden_bias += rate / len(target) * slope.sum(0)
            for k in range(2 * SIDE):
                at = around[k][order]
                by = np.argsort(at.astype(np.uint16), kind="stable")
                ordered = at[by]
                starts = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))
                counts = np.diff(np.concatenate((starts, [len(ordered)]))).astype(np.float32)
                # rare tokens move at the rate of their own rows
                self.inner[k][ordered[starts]] += rate * np.add.reduceat(np.take(slope, by, axis=0), starts, axis=0) / (counts[:, None] + 8)
        return out


tokens = H.words_of


def surroundings(ids: np.ndarray, owner: np.ndarray, n_texts: int, edge: int) -> list[np.ndarray]:
    """Tokens around every token; texts are set apart by edge tokens."""
    flat = np.full(len(ids) + SIDE * (n_texts + 1), edge, dtype=np.int64)
    at = np.arange(len(ids)) + SIDE * (owner + 1)
    flat[at] = ids
    return [flat[at + k] for k in (*range(-SIDE, 0), *range(1, SIDE + 1))]


def windows(texts: pa.Array | list[str | None], vocabulary: Vocabulary):
    """(tokens around, token, text) of every token of the texts."""
    words, owner = tokens(texts)
    ids = vocabulary.ids(words)
    return surroundings(ids, owner, len(texts), vocabulary.edge), ids, owner


def token_ids(docs: DataFrame, vocabulary, shards: int) -> DataFrame:
    """shard, doc_id, text_key and the ids of each document with tokens, 16 bits each."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            words, owner = tokens(batch.column("text"))
            ids = vocabulary.value.ids(words).astype(np.uint16)
            cuts = np.concatenate(([0], np.cumsum(np.bincount(owner, minlength=batch.num_rows)))).tolist()
            return {c: batch.column(c) for c in ("shard", "doc_id", "text_key")} | {"ids": [ids[i:j].tobytes() for i, j in zip(cuts[:-1], cuts[1:], strict=True)]}

        return work

    key = F.xxhash64("text")
    shard = F.pmod(F.xxhash64(F.coalesce("doc_id", key), F.lit(17)), F.lit(shards)).cast("int")
    rows = docs.select(shard.alias("shard"), F.col("doc_id").cast("long").alias("doc_id"), key.alias("text_key"), "text")
    return map_texts(rows, ["shard", "doc_id", "text_key", "text"], "shard int, doc_id long, text_key long, ids binary", make).where("length(ids) > 0")


def train(docs: DataFrame, vocabulary, start, shards: int) -> WindowNetwork:
    """One pass over all documents: steps in each shard from the common start, then the average weighted by tokens."""
    width = vocabulary.value.width
    edge = vocabulary.value.edge

    def steps(documents):
        """Steps over a shard's documents, of BATCH tokens or the first document that ends beyond them."""
        network, seen, held, n = WindowNetwork(width).load(start.value), 0, [], 0

        def take():
            nonlocal seen
            sizes = [len(h) for h in held]
            ids = np.concatenate(held).astype(np.int64)
            around = surroundings(ids, np.repeat(np.arange(len(held)), sizes), len(held), edge)
            for j in range(0, len(ids), 2 * BATCH):
                network.step([a[j : j + 2 * BATCH] for a in around], ids[j : j + 2 * BATCH], RATE / (1 + seen / SHARD_TOKENS))
                seen += len(ids[j : j + 2 * BATCH])

        for ids in documents:
            held.append(ids)
            n += len(ids)
            if n >= BATCH:
                take()
                held, n = [], 0
        if held:
            take()
        return network.vector(), seen

    def local(batches):
        from itertools import groupby

        def documents():
            for batch in batches:
                for shard, ids in zip(batch.column("shard").to_pylist(), batch.column("ids"), strict=True):
                    yield shard, np.frombuffer(ids.as_buffer(), dtype=np.uint16)

        total, seen, first = 0, 0, None
        for shard, some in groupby(documents(), key=lambda d: d[0]):
            first = shard if first is None else first
            vector, n = steps(ids for _, ids in some)
            total, seen = total + vector.astype(np.float64) * n, seen + n
        if seen:
            yield packed(list(enumerate(np.array_split((total / seen).astype(np.float32), PARTS))), [first] * PARTS, [seen] * PARTS)

    def packed(parts, first, seen):
        return pa.RecordBatch.from_arrays([pa.array([k for k, _ in parts], pa.int32()), pa.array(first, pa.int32()), pa.array([v.tobytes() for _, v in parts], pa.binary()), pa.array(seen, pa.int64())], names=["part", "first", "weights", "seen"])

    def averaged(batches):
        now, total, seen = None, 0, 0
        for batch in batches:
            for k, raw, n in zip(*(batch.column(c).to_pylist() for c in ("part", "weights", "seen")), strict=True):
                if k != now and seen:
                    yield packed([(now, (total / seen).astype(np.float32))], [0], [seen])
                    total, seen = 0, 0
                now = k
                total, seen = total + np.frombuffer(raw, dtype=np.float32).astype(np.float64) * n, seen + n
        if seen:
            yield packed([(now, (total / seen).astype(np.float32))], [0], [seen])

    schema = "part int, first int, weights binary, seen long"
    rows = token_ids(docs, vocabulary, shards).repartition(min(shards, MOST_TASKS), "shard").sortWithinPartitions("shard", "doc_id", "text_key").select("shard", "ids").mapInArrow(tidied(local), schema)
    rows = rows.repartition("part").sortWithinPartitions("part", "first").mapInArrow(tidied(averaged), schema).collect()
    if not rows:
        return WindowNetwork(width).load(start.value)
    return WindowNetwork(width).load(np.concatenate([np.frombuffer(r["weights"], dtype=np.float32) for r in sorted(rows, key=lambda r: r["part"])]))


def vocabulary_of(counts: DataFrame) -> Vocabulary:
    sizes = sorted(((r["n"], r["words"]) for r in counts.groupBy("n").agg(F.count(F.lit(1)).alias("words")).collect()), reverse=True)
    asked = sum(words for n, words in sizes if n >= LEAST) + SHARED + 1
    width = min(max(WIDTH, int(np.ceil(asked ** (1 / 3)))), MOST_WIDTH)
    held = np.cumsum([words for _, words in sizes]) <= KNOWN
    least = min((n for (n, _), some in zip(sizes, held, strict=True) if some), default=1 << 62)
    table = counts.where(F.col("n") >= least).toArrow()
    word, n = (table.column(c).to_numpy() for c in ("word", "n"))
    order = np.lexsort((word, -n))
    word, n = word[order], n[order]
    own = width**3 - 1 - SHARED

    def sums(batches):
        for batch in batches:
            got = np.bincount(Vocabulary.shared(batch.column("word").to_numpy().view(np.uint64)), batch.column("n").to_numpy(), SHARED)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(SHARED, dtype=np.int32)), pa.array(got.astype(np.int64))], names=["id", "n"])

    rare = counts.where(F.col("n") < least)
    of_ids = np.zeros(width**3, dtype=np.int64)
    of_ids[: len(n[:own])] = n[:own]
    of_ids[own:-1] = np.bincount(Vocabulary.shared(word[own:].view(np.uint64)), n[own:], SHARED)
    for r in rare.mapInArrow(tidied(sums), "id int, n long").groupBy("id").agg(F.sum("n").alias("n")).collect():
        of_ids[own + r["id"]] += r["n"]
    return Vocabulary(word[:own], width, of_ids, (word[own:], n[own:]), rare.where("n > 1"))


def fit(docs: DataFrame) -> tuple[Vocabulary, WindowNetwork]:
    sc = docs.sparkSession.sparkContext
    vocabulary = vocabulary_of(checkpointed(word_counts(docs)))
    start = WindowNetwork(vocabulary.width, vocabulary.counts)
    return vocabulary, train(docs, sc.broadcast(vocabulary), sc.broadcast(start.vector()), max(1, -(-vocabulary.tokens // SHARD_TOKENS)))


def score_documents(docs: DataFrame, vocabulary: Vocabulary, network: WindowNetwork) -> DataFrame:
    """doc_id, n_tokens, log_likelihood (natural, summed), mean_log_likelihood of every whole text."""
    sc = docs.sparkSession.sparkContext
    rare = MemberFilter.of(vocabulary.rest.select("word")) if vocabulary.rest is not None else None
    shared = sc.broadcast((vocabulary, network, rare))

    def make():
        from pyspark import TaskContext

        words_of, scorer, filter_ = shared.value
        row = TaskContext.get().partitionId() << 40

        def work(batch: pa.RecordBatch) -> dict:
            nonlocal row
            n_texts = batch.num_rows
            words, owner = tokens(batch.column("text"))
            ids = words_of.ids(words)
            around = surroundings(ids, owner, n_texts, words_of.edge)
            logs, unknown = words_of.shares(words, ids)
            for j in range(0, len(ids), 2 * BATCH):
                logs[j : j + 2 * BATCH] += scorer.step([a[j : j + 2 * BATCH] for a in around], ids[j : j + 2 * BATCH])
            total, counts = np.bincount(owner, logs, n_texts), np.bincount(owner, minlength=n_texts)
            at = np.flatnonzero(unknown)
            at = at[filter_.may_hold(words[at])] if filter_ is not None else at[:0]
            rows = np.concatenate((np.arange(n_texts), owner[at])) + row
            row += n_texts
            none = pa.nulls(len(at))
            joined = lambda values, kind: pa.concat_arrays([pa.array(values, kind), none.cast(kind)])
            word = pa.concat_arrays([pa.nulls(n_texts, pa.int64()), pa.array(H.signed(words[at]))])
            doc_id = batch.column("doc_id").cast(pa.int64())
            return {"row": rows, "word": word, "doc_id": pa.concat_arrays([doc_id, none.cast(pa.int64())]), "n_tokens": joined(counts, pa.int64()), "log_likelihood": joined(total, pa.float64())}

        return work

    both = map_texts(docs, ["doc_id", "text"], "row long, word long, doc_id long, n_tokens long, log_likelihood double", make)
    if rare is not None:
        both = checkpointed(both)
        more = both.where("word is not null").select("row", "word").join(vocabulary.rest, "word").groupBy("row").agg(F.sum(F.log("n")).alias("more"))
        out = both.where("word is null").join(more, "row", "left").withColumn("log_likelihood", F.col("log_likelihood") + F.coalesce("more", F.lit(0.0)))
    else:
        out = both
    mean = F.when(F.col("n_tokens") > 0, F.col("log_likelihood") / F.col("n_tokens"))
    return out.select("doc_id", "n_tokens", "log_likelihood", mean.alias("mean_log_likelihood"))


def saved(network: WindowNetwork) -> bytes:
    """The weights as bytes of a numpy file."""
    out = io.BytesIO()
    np.save(out, network.vector())
    return out.getvalue()


def op9_pseudo_likelihood(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    return score_documents(docs, *fit(docs))
