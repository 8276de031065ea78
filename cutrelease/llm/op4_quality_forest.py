"""Quality rules: an isolation forest over rule statistics.

Every document gets the base rule counts and a vector of rates made from them. A forest of random splits, grown on
good labelled rows inside the box that all labelled rows span, gives each vector its mean path length; the score
2^(-path/normal) is near 1 for what few splits isolate. A part of the box without good rows is a leaf at once, so
dense clusters of poor rows can't hide in it. The threshold is set on labelled rows: the lowest
score that rejects at most `spared` of the good ones and lies half-way to the next bad one.

Null and empty texts have no words and fail the base rule. Without labelled rows of both kinds the forest rejects
nothing. Rows repeat as in the input; labels of unknown documents are unused.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import MemberFilter, checkpointed, map_texts, read_table, tidied

#: At most so many labelled rows grow the forest (its threshold is set on all), those of the smallest hash of their doc_id.
LABELLED_ROWS = 4000
TREES, TREE_ROWS, SEED = 96, 1024, 20
#: Share of good labelled rows that the threshold may reject.
SPARED = 0.002

#: Fixed values of the base rule.
MIN_WORDS, REPEAT_PERCENT = 50, 50
SYMBOLS = np.frombuffer(b"#*$%&|<>", dtype=np.uint8)
SPACES = np.frombuffer(b"\x20\x09\x0a\x0b\x0c\x0d", dtype=np.uint8)

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
RATES = ("chars_a_word", "symbols_a_word", "marks_a_word", "dup_line_share", "repeat_share", "upper_share", "digit_share")


def rule_counts(text: str | None) -> tuple[list[int], list[float]]:
    """The base counts and the rates of one whole text."""
    if not text:
        return [0] * len(COUNTS), [0.0] * len(RATES)
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    n = len(words)
    if not n:
        return [0, 0, int(np.isin(np.frombuffer(raw, np.uint8), SYMBOLS).sum()), 0, 0], [0.0] * len(RATES)
    histogram = np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256)
    chars = len(raw) - int(histogram[128:192].sum()) - int(histogram[SPACES].sum())
    symbols = int(histogram[SYMBOLS].sum())
    lines = [x for x in raw.split(b"\n") if not x.isspace() and x]
    dup_lines = len(lines) - len(set(lines))
    repeats = repeated_words(words)
    upper, lower, digits = (int(histogram[a:b].sum()) for a, b in ((65, 91), (97, 123), (48, 58)))
    marks = int(histogram[33:127].sum()) - upper - lower - digits
    rates = [chars / n, symbols / n, marks / n, dup_lines / max(1, len(lines)), repeats / n, upper / max(1, upper + lower), digits / max(1, chars)]
    return [n, chars, symbols, dup_lines, repeats], rates


def repeated_words(words: list[bytes], window: int = 3) -> int:
    """Words inside windows that occur twice or more, first occurrences included."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    known: dict[bytes, int] = {}
    ids = np.array([known.setdefault(w, len(known)) for w in words], dtype=np.int64)
    key = ids[:n]
    base = len(known)
    for k in range(1, window):
        if base > (1 << 62) // max(1, len(known)):
            key = np.unique(key, return_inverse=True)[1].astype(np.int64)
            base = int(key.max()) + 1
        key, base = key * len(known) + ids[k : k + n], base * len(known)
    order = np.argsort(key, kind="stable")
    ordered = key[order]
    same = ordered[1:] == ordered[:-1]
    if not same.any():
        return 0
    often = np.zeros(n, dtype=bool)
    often[order[1:][same]] = True
    often[order[:-1][same]] = True
    hit = np.zeros(len(words), dtype=bool)
    for k in range(window):
        hit[k : k + n] |= often
    return int(hit.sum())


def base_failed(counts) -> bool:
    return counts[0] < MIN_WORDS or 100 * counts[4] > REPEAT_PERCENT * counts[0]


def usual_path(n: int) -> float:
    """Mean depth of an unsuccessful search among n rows."""
    return 0.0 if n < 2 else 2 * (np.log(n - 1) + np.euler_gamma) - 2 * (n - 1) / n if n > 2 else 1.0


@dataclass
class Forest:
    """All trees in one set of flat node arrays; a leaf points to itself."""

    statistic: np.ndarray
    cut: np.ndarray
    below: np.ndarray
    above: np.ndarray
    depth: np.ndarray
    roots: np.ndarray
    levels: int
    normal: float
    threshold: float = np.inf

    @classmethod
    def grow(cls, rows: np.ndarray, box: np.ndarray, trees: int = TREES, tree_rows: int = TREE_ROWS, seed: int = SEED) -> Forest:
        dice = np.random.default_rng(seed)
        size = min(tree_rows, len(rows))
        levels = int(np.ceil(np.log2(max(size, 2))))
        nodes: list[list[float]] = []

        def node(part: np.ndarray, depth: int, low: np.ndarray, high: np.ndarray) -> int:
            at = len(nodes)
            nodes.append([0, 0.0, at, at, depth + usual_path(len(part))])
            spread = np.flatnonzero(high > low) if len(part) and depth < levels else []
            if len(spread):
                k = int(dice.choice(spread))
                cut = dice.uniform(low[k], high[k])
                left = part[:, k] < cut
                under, over = high.copy(), low.copy()
                under[k] = over[k] = cut
                nodes[at][:2] = [k, cut]
                nodes[at][2], nodes[at][3] = node(part[left], depth + 1, low, under), node(part[~left], depth + 1, over, high)
            return at

        low, high = box.min(0), box.max(0)
        roots = [node(rows[dice.choice(len(rows), size, replace=False)], 0, low, high) for _ in range(trees)]
        a = np.array(nodes)
        return cls(a[:, 0].astype(np.int64), a[:, 1], a[:, 2].astype(np.int64), a[:, 3].astype(np.int64), a[:, 4], np.array(roots), levels, max(usual_path(size), 1e-9))

    def score(self, rows: np.ndarray) -> np.ndarray:
        at = np.repeat(self.roots[None, :], len(rows), 0)
        line = np.arange(len(rows))[:, None]
        for _ in range(self.levels + 1):
            at = np.where(rows[line, self.statistic[at]] < self.cut[at], self.below[at], self.above[at])
        return np.exp2(-self.depth[at].mean(1) / self.normal)

    def calibrate(self, rows: np.ndarray, good: np.ndarray, spared: float = SPARED) -> Forest:
        scores = self.score(rows)
        fine, poor = np.sort(scores[good]), np.sort(scores[~good])
        if len(fine) and len(poor):
            floor = fine[min(len(fine) - 1, int(np.ceil((1 - spared) * len(fine))) - 1)]
            beyond = poor[poor > floor]
            self.threshold = float((floor + beyond[0]) / 2) if len(beyond) else np.inf
        return self


def rule_statistics(docs: DataFrame, forest=None, some=None) -> DataFrame:
    """Counts and rates of every whole text; with a broadcast forest also its score. With a broadcast filter of doc_ids
    only its members are judged, and a few others."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            if some is not None:
                batch = batch.filter(pa.array(some.value.may_hold(batch.column("doc_id").to_numpy(zero_copy_only=False).view(np.uint64))))
            both = [rule_counts(t) for t in batch.column("text").to_pylist()]
            counts, rates = [c for c, _ in both], np.array([r for _, r in both]).reshape(len(both), len(RATES))
            failed = [base_failed(c) for c in counts]
            out = {"doc_id": batch.column("doc_id"), "base_failed": failed, "rates": list(rates)}
            out |= {name: [c[k] for c in counts] for k, name in enumerate(COUNTS)}
            if forest is not None:
                grown = forest.value
                score = grown.score(rates) if len(both) else np.zeros(0)
                out |= {"score": score, "kept": ~np.array(failed, dtype=bool) & (score < grown.threshold)}
            return out

        return work

    schema = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", base_failed boolean, rates array<double>"
    return map_texts(docs, ["doc_id", "text"], schema + (", kept boolean, score double" if forest is not None else ""), make)


def labelled_sample(docs: DataFrame, labels: DataFrame, rows: int = LABELLED_ROWS) -> DataFrame:
    """Texts of a bounded number of labelled documents, with their label."""
    chosen = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("__quality"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    return docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")


def fit_forest(docs: DataFrame, labels: DataFrame, rows: int = LABELLED_ROWS) -> Forest | None:
    sample = labelled_sample(docs, labels, rows)
    known = {r[0]: r[1] for r in labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows).collect()}
    got = rule_statistics(sample).where("not base_failed").select("doc_id", "rates").collect()
    got.sort(key=lambda r: (r[0], r[1]))
    if not got:
        return None
    rates, good = np.array([r[1] for r in got]), np.array([known[r[0]] > 0 for r in got])
    return calibrated(Forest.grow(rates[good] if good.any() else rates, rates), docs, labels)


def calibrated(forest: Forest, docs: DataFrame, labels: DataFrame, spared: float = SPARED) -> Forest:
    """The threshold of Forest.calibrate from the scores of all labelled documents; the driver sees the good ones that
    may be lost."""
    sc = docs.sparkSession.sparkContext
    known = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    some = sc.broadcast(MemberFilter.of(known.select("doc_id")))

    texts = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    scores = rule_statistics(texts, sc.broadcast(forest), some).where("not base_failed").select("doc_id", "score")
    scores = checkpointed(scores.join(known, "doc_id").select("score", (F.col("quality") > 0).alias("good")))
    fine, poor = scores.where("good"), scores.where("not good")
    n = fine.count()
    if not n or poor.isEmpty():
        return forest
    lost = n - min(n, int(np.ceil((1 - spared) * n)))
    floor = fine.orderBy(F.desc("score")).limit(lost + 1).agg(F.min("score")).first()[0]
    beyond = poor.where(F.col("score") > F.lit(floor)).agg(F.min("score")).first()[0]
    forest.threshold = float((floor + beyond) / 2) if beyond is not None else np.inf
    return forest


def judge_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Base counts, base_failed, kept, rates and score of every document."""
    forest = fit_forest(docs, labels)
    if forest is None:
        forest = Forest.grow(np.zeros((2, len(RATES))), np.zeros((2, len(RATES))))
    return rule_statistics(docs, docs.sparkSession.sparkContext.broadcast(forest))


def op4_quality_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge_quality(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))
    return judged.select("doc_id", *COUNTS, "base_failed", "kept", "score")


def stage_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the rules keep, in one pass that carries all columns through."""
    forest = fit_forest(docs, read_table(spark, sf_dir, "labels"))
    shared = spark.sparkContext.broadcast(forest) if forest is not None else None

    def keep(batches):
        grown = shared.value if shared is not None else None
        for batch in batches:
            both = [rule_counts(t) for t in batch.column("text").to_pylist()]
            kept = np.array([not base_failed(c) for c, _ in both], dtype=bool)
            if grown is not None and len(both):
                kept &= grown.score(np.array([r for _, r in both])) < grown.threshold
            yield batch.filter(pa.array(kept))

    return docs.mapInArrow(tidied(keep), docs.schema)
