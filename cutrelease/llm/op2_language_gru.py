"""Language identification by a bidirectional gated recurrent network over bytes.

Both directions read windows of WINDOW bytes from a zero state; each position's two states give language
probabilities, and a document's probability is their mean over its letters (ASCII letters and bytes above 127). The
network is trained here, in numpy, by backpropagation through time with Adam, on crops of a bounded sample of rows with
a language whose crc32(doc_id) mod 5 is not 0. lang, source and doc_id are no inputs of a prediction.

Null texts and texts without a letter give `und` and score 0. Without a row to learn from all texts do. Of languages
with equal probability the first by name is given. Repeated rows come back as in the input, with equal predictions, and
count once in the sample, from which languages beyond the LANGUAGES most frequent are left out.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

from .base import map_texts, read_table

#: The sample: languages and rows a language at most, crops a row and characters a crop.
LANGUAGES, ROWS_A_LANGUAGE, CROPS, CROP_CHARS = 256, 1200, 4, 96
WINDOW, HIDDEN = 64, 12
STEPS, BATCH, RATE, SEED = 240, 192, 0.02, 5
LETTER = re.compile(r"[^\W\d_]")
IS_LETTER = np.array([b > 127 or chr(b).isalpha() for b in range(256)])


def softmax(z: np.ndarray) -> np.ndarray:
    z = np.exp(z - z.max(0))
    return z / z.sum(0)


class Direction:
    """One gated recurrent reader; arrays have features first and windows last."""

    def __init__(self, dice, hidden: int):
        self.table = (dice.standard_normal((3 * hidden, 256)) * 0.3).astype(np.float32)
        self.weight = (dice.standard_normal((3 * hidden, hidden)) * 0.3).astype(np.float32)
        self.hidden = hidden

    def parameters(self):
        return [self.table, self.weight]

    def read(self, codes: np.ndarray, keep: bool = False):
        """States after each of the bytes of codes (steps x windows): hidden x steps x windows."""
        h, steps, n = self.hidden, *codes.shape
        states = np.empty((h, steps, n), dtype=np.float32)
        state = np.zeros((h, n), dtype=np.float32)
        inputs, kept = np.empty((3 * h, n), dtype=np.float32), []
        for t in range(steps):
            np.take(self.table, codes[t], axis=1, out=inputs, mode="clip")
            gates = self.weight[: 2 * h] @ state
            gates += inputs[: 2 * h]
            # piecewise linear gates
            gates *= 0.25
            gates += 0.5
            np.maximum(gates, 0, out=gates)
            np.minimum(gates, 1, out=gates)
            reset = gates[h:] * state
            new = self.weight[2 * h :] @ reset
            new += inputs[2 * h :]
            np.tanh(new, out=new)
            if keep:
                kept.append((state, gates, reset, new))
            # state + update * (new - state)
            state = state + gates[:h] * (new - state)
            states[:, t] = state
        return (states, kept) if keep else states

    def gradients(self, codes: np.ndarray, kept, d_states: np.ndarray):
        h, steps, n = self.hidden, *codes.shape
        d_table, d_weight = np.zeros_like(self.table), np.zeros_like(self.weight)
        carry = np.zeros((h, n), dtype=np.float32)
        for t in range(steps - 1, -1, -1):
            state, gates, reset, new = kept[t]
            d = d_states[:, t] + carry
            d_new = d * gates[:h] * (1 - new * new)
            d_reset = self.weight[2 * h :].T @ d_new
            d_gates = np.concatenate((d * (new - state), d_reset * state))
            d_gates *= 0.25 * ((gates > 0) & (gates < 1))
            carry = d * (1 - gates[:h]) + d_reset * gates[h:] + self.weight[: 2 * h].T @ d_gates
            d_weight[: 2 * h] += d_gates @ state.T
            d_weight[2 * h :] += d_new @ reset.T
            flow = np.concatenate((d_gates, d_new))
            order = np.argsort(codes[t], kind="stable")
            ordered = codes[t][order]
            starts = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))
            d_table[:, ordered[starts]] += np.add.reduceat(flow[:, order], starts, axis=1)
        return [d_table, d_weight]


class LanguageNetwork:
    def __init__(self, languages: list[str], hidden: int = HIDDEN, seed: int = SEED):
        dice = np.random.default_rng(seed)
        self.languages = languages
        self.forward, self.backward = Direction(dice, hidden), Direction(dice, hidden)
        self.out = (dice.standard_normal((len(languages), 2 * hidden)) * 0.1).astype(np.float32)
        self.bias = np.zeros((len(languages), 1), dtype=np.float32)

    def parameters(self):
        return [*self.forward.parameters(), *self.backward.parameters(), self.out, self.bias]

    def positions(self, codes: np.ndarray) -> np.ndarray:
        """Probabilities of each language at each position: languages x steps x windows."""
        h = self.forward.hidden
        logits = self.out[:, :h] @ self.forward.read(codes).reshape(h, -1)
        logits += self.out[:, h:] @ self.backward.read(codes[::-1])[:, ::-1].reshape(h, -1)
        logits += self.bias
        return softmax(logits).reshape(-1, *codes.shape)

    def fit(self, crops: list[tuple[bytes, int]], steps: int = STEPS, batch: int = BATCH, rate: float = RATE, seed: int = SEED) -> LanguageNetwork:
        dice = np.random.default_rng(seed)
        by_language = [[c for c, k in crops if k == label] for label in range(len(self.languages))]
        by_language = [c for c in by_language if c]
        labels = sorted({k for _, k in crops})
        moments = [(np.zeros_like(p), np.zeros_like(p)) for p in self.parameters()]
        h = self.forward.hidden
        for step in range(1, steps + 1):
            picked = dice.integers(len(labels), size=batch)
            codes = np.full((WINDOW, batch), 32, dtype=np.int64)
            for i, k in enumerate(picked):
                some = by_language[k][int(dice.integers(len(by_language[k])))]
                some = some[int(dice.integers(max(1, len(some) - WINDOW + 1))) :][:WINDOW]
                codes[: len(some), i] = np.frombuffer(some, dtype=np.uint8)
            truth = np.array(labels)[picked]
            ahead, kept_a = self.forward.read(codes, True)
            back, kept_b = self.backward.read(codes[::-1], True)
            both = np.concatenate((ahead, back[:, ::-1])).reshape(2 * h, -1)
            d = softmax(self.out @ both + self.bias).reshape(-1, WINDOW, batch)
            d[truth, :, np.arange(batch)] -= 1
            d = (d * IS_LETTER[codes] / codes.size).astype(np.float32).reshape(len(self.languages), -1)
            d_both = (self.out.T @ d).reshape(2 * h, WINDOW, batch)
            found = [*self.forward.gradients(codes, kept_a, d_both[:h]), *self.backward.gradients(codes[::-1], kept_b, d_both[h:, ::-1]), d @ both.T, d.sum(1, keepdims=True)]
            size = np.sqrt(sum(float((g * g).sum()) for g in found))
            now = rate * (1 - step / (steps + 1))
            for p, g, (m, v) in zip(self.parameters(), found, moments, strict=True):
                g = g / max(1.0, size)
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                p -= now * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-6)
        return self

    def documents(self, texts: list[str | None]) -> list[tuple[str, float]]:
        """(language, probability) of whole texts."""
        raws = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
        counts = np.array([-(-len(r) // WINDOW) for r in raws], dtype=np.int64)
        owner = np.repeat(np.arange(len(raws)), counts)
        flat = np.frombuffer(b"".join(r.ljust(int(c) * WINDOW) for r, c in zip(raws, counts, strict=True)), dtype=np.uint8).reshape(-1, WINDOW)
        total, letters = np.zeros((len(raws), len(self.languages))), np.zeros(len(raws))
        for i in range(0, len(flat), 4096):
            codes = np.ascontiguousarray(flat[i : i + 4096].T).astype(np.int64)
            weight = IS_LETTER[codes].astype(np.float32)
            pooled = (self.positions(codes) * weight).sum(1)
            for k in range(len(self.languages)):
                total[:, k] += np.bincount(owner[i : i + 4096], pooled[k], len(raws))
            letters += np.bincount(owner[i : i + 4096], weight.sum(0), len(raws))
        out = []
        for text, row, n in zip(texts, total, letters, strict=True):
            if not text or not n or not LETTER.search(text):
                out.append(("und", 0.0))
            else:
                k = int(row.argmax())
                out.append((self.languages[k], float(min(1.0, row[k] / n))))
        return out


def crops(docs: DataFrame) -> DataFrame:
    """lang and crops of a bounded number of rows of each language, those of the smallest hash of doc_id and text.

    Counts by language come first, and those of the LANGUAGES most frequent go to all tasks, so that of a frequent one
    only a share of a few times the bound leaves the scan, as crops; equal rows are one before they are ranked."""
    learn = F.crc32(F.col("doc_id").cast("string")) % 5 != 0
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & learn)
    span = F.greatest(F.length("text") - CROP_CHARS, F.lit(1))
    pieces = [F.substring("text", (F.pmod(F.xxhash64("doc_id", F.lit(k)), span) + 1).cast("int"), F.lit(CROP_CHARS)) for k in range(CROPS)]
    counts = rows.groupBy(F.col("lang").alias("__lang")).agg(F.count(F.lit(1)).alias("__n"))
    counts = F.broadcast(counts.orderBy(F.desc("__n"), "__lang").limit(LANGUAGES))
    # the place of the hash in its range, from 0 to 1, is below four times the share that the bound is of the rows
    early = (F.xxhash64("doc_id", "text").cast("double") / 2.0**64 + 0.5) * F.col("__n") <= 4.0 * ROWS_A_LANGUAGE
    rows = rows.join(counts, F.col("lang") == F.col("__lang")).where(early)
    rows = rows.groupBy("lang", F.xxhash64("doc_id", "text").alias("__order")).agg(F.min(F.array(*pieces)).alias("crops"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy("__order"))
    return rows.withColumn("__place", place).where(F.col("__place") <= ROWS_A_LANGUAGE).select("lang", "crops")


def fit_network(docs: DataFrame) -> LanguageNetwork | None:
    rows = sorted((r[0], list(r[1])) for r in crops(docs).collect())
    languages = sorted({lang for lang, _ in rows})
    examples = [(c.encode("utf-8", "surrogatepass"), languages.index(lang)) for lang, cs in rows for c in cs if LETTER.search(c)]
    return LanguageNetwork(languages).fit(examples) if examples else None


def identify_languages(docs: DataFrame, network: LanguageNetwork | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every document."""
    network = network or fit_network(docs)
    shared = docs.sparkSession.sparkContext.broadcast(network)

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            texts = batch.column("text").to_pylist()
            got = shared.value.documents(texts) if shared.value is not None else [("und", 0.0)] * len(texts)
            held = [i is not None and zlib.crc32(str(i).encode()) % 5 == 0 for i in batch.column("doc_id").to_pylist()]
            return {"doc_id": batch.column("doc_id"), "held_out": held, "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]}

        return work

    return map_texts(docs, ["doc_id", "text"], "doc_id long, held_out boolean, lang_pred string, score double", make)


def op2_language_gru(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify_languages(read_table(spark, sf_dir, "documents"))
