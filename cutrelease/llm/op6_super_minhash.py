"""Near duplicates by SuperMinHash signatures, banding, exact verification and component merging.

An element visits the registers in the order of a random permutation of its own; at step j it leaves j plus a random
fraction where that is lower. Steps run for all elements of a document at once, and end when no register can fall any
more, for long documents after one or two.

Documents of equal shingle sets are one class, held by its least doc_id. Classes that share a band key are compared by
signature in blocks; the links that look close enough join classes into coarse groups. Inside a coarse group full
shingle sets decide every pair, by products of 0/1 matrices over blocks of bounded size. A task gives links that
connect what it has found linked, never all its pairs, so links are as many as classes at most for each block; links
inside the connected parts add nothing. A document's component is the least doc_id that verified links reach.

Null and empty texts, and texts without words, have no shingles and link with nothing. A null doc_id links with
nothing, has a null component and is kept. Repeated rows of one doc_id are one node.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import hashing as H
from .base import MemberFilter, checkpointed, join_hot, map_groups, map_texts, read_table
from .graph import components

REGISTERS, BAND_ROWS = 96, 4
BANDS = REGISTERS // BAND_ROWS
#: Estimates of similarity may lie so far below the true one: over five deviations of REGISTERS draws at 0.85.
SLACK = 0.25
#: Classes a block of signatures, and classes and shingles a block of full sets.
SIGNATURE_BLOCK, SET_BLOCK, SET_BLOCK_SHINGLES = 1024, 256, 1 << 20


def shingle_sets(texts: pa.Array | list[str | None], size: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each whole text."""
    return [np.unique(H.shingles(words, size)) for words in H.sequences(texts)]


def signatures(sets: list[np.ndarray], registers: int = REGISTERS) -> np.ndarray:
    """SuperMinHash signatures, one row a set (an empty set keeps infinity)."""
    m = registers
    least = np.full((len(sets), m), np.inf)
    open_ids = [i for i, s in enumerate(sets) if len(s)]
    order = None
    sizes = np.array([len(sets[i]) for i in open_ids], dtype=np.int64)
    elements = np.concatenate([sets[i] for i in open_ids]) if open_ids else np.zeros(0, np.uint64)
    owner = np.repeat(np.array(open_ids, dtype=np.int64), sizes)
    flat = least.reshape(-1)
    for j in range(m):
        if not len(elements):
            break
        dice = H.mix(elements, 10 + j)
        fraction = (dice >> np.uint64(32)).astype(np.float64) / 2.0**32
        pick = j + ((dice & np.uint64(0xFFFFFFFF)) * np.uint64(m - j) >> np.uint64(32)).astype(np.int64)
        if j == 0:
            register = pick
        else:
            if order is None:  # the permutation of those that go on, with their first step redone
                order = np.tile(np.arange(m, dtype=np.uint8), (len(elements), 1))
                first = ((H.mix(elements, 10) & np.uint64(0xFFFFFFFF)) * np.uint64(m) >> np.uint64(32)).astype(np.int64)
                order[np.arange(len(elements)), first] = 0
                order[:, 0] = first
            line = np.arange(len(elements))
            register = order[line, pick].astype(np.int64)
            order[line, pick] = order[:, j]
            order[:, j] = register
        np.minimum.at(flat, owner * m + register, j + fraction)
        going = least.max(1) >= j + 1
        stay = going[owner]
        if not stay.all():
            elements, owner = elements[stay], owner[stay]
            order = order[stay] if order is not None else None
    return least


def band_keys(signature: np.ndarray, band_rows: int = BAND_ROWS) -> np.ndarray:
    """One 64-bit key for each band of each signature."""
    bits = signature.view(np.uint64).reshape(len(signature), -1, band_rows)
    key = np.broadcast_to(np.arange(bits.shape[1], dtype=np.uint64), bits.shape[:2]).copy()
    for k in range(band_rows):
        key = H.mix(key ^ bits[:, :, k], 3)
    return key


def profiles(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, number of shingles, 128-bit name of the shingle set, one byte a register, band keys."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            sets = shingle_sets(batch.column("text"), size)
            signature = signatures(sets)
            keys = band_keys(signature)
            short = (H.mix(signature.view(np.uint64), 5) >> np.uint64(56)).astype(np.uint8)
            names = set_names(sets)
            return {"doc_id": batch.column("doc_id"), "n_shingles": [len(s) for s in sets], "set_a": names[0], "set_b": names[1], "brief": [row.tobytes() for row in short], "bands": list(H.signed(keys))}

        return work

    return map_texts(docs, ["doc_id", "text"], "doc_id long, n_shingles long, set_a long, set_b long, brief binary, bands array<long>", make)


def in_blocks(members: DataFrame, group: str, id_column: str, blocks) -> DataFrame:
    """Rows of a group meet in pairs of blocks: a row goes once to each other block of its group. Adds `part`."""
    own = F.pmod(F.xxhash64(F.col(id_column), F.lit(11)), F.col("__n"))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("__n") - 1))
    dealt = members.withColumn("__n", blocks.cast("long")).withColumn("__own", own.cast("long")).withColumn("__other", other)
    return dealt.withColumn("part", F.xxhash64(F.col(group), F.least("__own", "__other"), F.greatest("__own", "__other"))).drop("__n", "__own", "__other")


def forest_of(linked: np.ndarray, ids: np.ndarray) -> list[tuple[int, int]]:
    """Links that connect all that a 0/1 matrix connects: each row's least reached id, found by widening fronts."""
    left = np.ones(len(ids), dtype=bool)
    out = []
    for i in np.argsort(ids, kind="stable"):
        if not left[i]:
            continue
        left[i] = False
        front = [i]
        while front:
            reached = np.flatnonzero(linked[front].any(0) & left)
            left[reached] = False
            out += [(int(ids[i]), int(ids[k])) for k in reached]
            front = list(reached)
    return out


def look_alike(briefs: np.ndarray, least_share: float) -> np.ndarray:
    n = len(briefs)
    same = np.zeros((n, n), dtype=np.uint8)
    for k in range(briefs.shape[1]):
        column = briefs[:, k]
        same += column[:, None] == column[None, :]
    return same >= least_share * briefs.shape[1]


def similar(sets: list[np.ndarray], numerator: int, denominator: int) -> np.ndarray:
    """Matrix of pairs whose intersection is numerator/denominator of their union or more."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets], dtype=np.int64)
    if n == 2:
        shared = len(np.intersect1d(*sets, assume_unique=True))
        fits = denominator * shared >= numerator * (int(sizes.sum()) - shared)
        return np.array([[False, fits], [fits, False]])
    every = np.concatenate(sets)
    owner = np.repeat(np.arange(n), sizes)
    order = np.argsort(every, kind="stable")
    every, owner = every[order], owner[order]
    column = np.cumsum(np.concatenate(([True], every[1:] != every[:-1]))) - 1
    often = np.bincount(column)[column] > 1
    column, owner = column[often], owner[often]
    both = np.zeros((n, n), dtype=np.int64)
    if len(column):
        column = np.cumsum(np.concatenate(([True], column[1:] != column[:-1]))) - 1
        step = max(64, (1 << 20) // n)
        for low in range(0, int(column[-1]) + 1, step):
            a, b = np.searchsorted(column, [low, low + step])
            grid = np.zeros((n, min(step, int(column[-1]) + 1 - low)), dtype=np.float32)
            grid[owner[a:b], column[a:b] - low] = 1
            both += (grid @ grid.T).astype(np.int64)
    linked = denominator * both >= numerator * (sizes[:, None] + sizes[None, :] - both)
    np.fill_diagonal(linked, False)
    return linked


def near_duplicates(docs: DataFrame, shingle: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row."""
    seen = checkpointed(profiles(docs, shingle))
    named = seen.where("doc_id is not null and n_shingles > 0")
    # a table without a partitioning by set, so that the join deals both sides by set and doc_id
    classes = checkpointed(named.groupBy("set_a", "set_b", "n_shingles").agg(F.min("doc_id").alias("holder"), F.count(F.lit(1)).alias("rows")))
    held = named.join(classes.drop("rows").withColumnRenamed("holder", "doc_id"), ["set_a", "set_b", "n_shingles", "doc_id"], "left_semi").dropDuplicates(["set_a", "set_b", "n_shingles"])
    # a doc_id that holds several sets (repeated ids) stands for each of them
    held = held.withColumn("class_id", F.xxhash64("set_a", "set_b", "n_shingles"))
    keys = held.select("doc_id", "class_id", "n_shingles", F.explode("bands").alias("key"))
    often = keys.groupBy("key").agg(F.count(F.lit(1)).alias("members")).where("members > 1")
    members = keys.join(often, "key").join(held.select("class_id", "brief"), "class_id")
    least_share = max(0.0, percent / 100 - SLACK)
    dealt = in_blocks(members, "key", "class_id", F.ceil(F.col("members") / SIGNATURE_BLOCK))

    def alike(batch: pa.RecordBatch) -> list[tuple]:
        names = batch.column("class_id").to_numpy()
        briefs = np.frombuffer(b"".join(batch.column("brief").to_pylist()), dtype=np.uint8).reshape(len(names), -1)
        if len(names) == 2:
            return [(int(names[0]), int(names[1]))] if (briefs[0] == briefs[1]).mean() >= least_share else []
        return forest_of(look_alike(briefs, least_share), names)

    close = map_groups(dealt.select("part", "class_id", "brief"), "part", "a long, b long", alike)
    coarse = components(close)
    # full sets of the members of coarse groups
    groups = coarse.select(F.col("node").alias("class_id"), F.col("component").alias("group"))
    groups = groups.unionByName(coarse.select(F.col("component").alias("class_id"), F.col("component").alias("group")).distinct())
    chosen = held.select("doc_id", "class_id", "set_a", "set_b", "n_shingles").join(groups, "class_id")
    sizes = chosen.groupBy("group").agg(F.count(F.lit(1)).alias("members"), F.sum("n_shingles").alias("shingles"))
    chosen = checkpointed(chosen.join(sizes, "group").drop("n_shingles"))
    blocks = F.greatest(F.ceil(F.col("members") / SET_BLOCK), F.ceil(F.col("shingles") / SET_BLOCK_SHINGLES))
    met = in_blocks(chosen.join(full_sets(docs, chosen.select("doc_id"), shingle), ["doc_id", "set_a", "set_b"]), "group", "class_id", blocks)

    def verified(batch: pa.RecordBatch) -> list[tuple]:
        sets = [np.frombuffer(b, dtype=np.uint64) for b in batch.column("elements").to_pylist()]
        return forest_of(similar(sets, percent, 100), batch.column("doc_id").to_numpy())

    links = map_groups(met.select("part", "doc_id", "elements"), "part", "a long, b long", verified)
    final = components(links)
    total = classes.agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0]
    decided = checkpointed(classes.join(final.withColumnRenamed("node", "holder"), "holder", "left"))
    known = join_hot(named.select("doc_id", "n_shingles", "set_a", "set_b"), decided, ["set_a", "set_b", "n_shingles"], F.col("rows"), int(total)).select("doc_id", "n_shingles", "holder", "component")
    others = seen.where("doc_id is null or n_shingles = 0").select("doc_id", "n_shingles", F.lit(None).cast("long").alias("holder"), F.lit(None).cast("long").alias("component"))
    known = known.unionByName(others)
    component = F.when(F.col("n_shingles") > 0, F.coalesce("component", "holder", "doc_id")).otherwise(F.col("doc_id"))
    return known.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), component).alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def set_names(sets: list[np.ndarray]) -> list[list[int]]:
    """128 bits that name each set, as two columns."""
    with np.errstate(over="ignore"):
        return [[int(H.signed(H.mix(s, salt).sum(keepdims=True))[0]) if len(s) else 0 for s in sets] for salt in (6, 7)]


def full_sets(docs: DataFrame, ids: DataFrame, size: int) -> DataFrame:
    """doc_id, set name and all shingles of the documents named; the filter lets a few others pass."""
    wanted = docs.sparkSession.sparkContext.broadcast(MemberFilter.of(ids))

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            batch = batch.filter(pa.array(wanted.value.may_hold(batch.column("doc_id").to_numpy(zero_copy_only=False).view(np.uint64))))
            sets = shingle_sets(batch.column("text"), size)
            names = set_names(sets)
            return {"doc_id": batch.column("doc_id"), "set_a": names[0], "set_b": names[1], "elements": [s.tobytes() for s in sets]}

        return work

    found = map_texts(docs.where("doc_id is not null"), ["doc_id", "text"], "doc_id long, set_a long, set_b long, elements binary", make)
    # a doc_id comes twice where rows repeat
    return found.groupBy("doc_id", "set_a", "set_b").agg(F.first("elements").alias("elements"))


def op6_super_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "documents"), shingle=3, percent=85)


def stage_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group, that of the least doc_id, at five-word shingles and a similarity of 0.8."""
    kept = near_duplicates(docs).where("kept").select(F.col("doc_id").alias("__kept")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("__kept")), "left_semi")


SQL = r"""
with recursive w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w from documents
), s as (
  select distinct doc_id, s from (
    select doc_id, unnest(case when len(w) = 0 then [] when len(w) < 3 then [array_to_string(w, ' ')]
      else list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' ')) end) s from w)
), n as (select doc_id, count(*) n from s group by doc_id
), p as (
  select a.doc_id a, b.doc_id b, count(*) c from s a join s b on a.s = b.s and a.doc_id < b.doc_id group by 1, 2
), l as (
  select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * c >= 85 * (x.n + y.n - c)
), e as (select a, b from l union select b, a from l
), r as (
  select doc_id node, doc_id other from documents union select r.node, e.b from r join e on r.other = e.a
), k as (select node, min(other) component_id from r group by node)
select d.doc_id, cast(coalesce(n, 0) as bigint) n_shingles, component_id, d.doc_id = component_id kept
from documents d left join n using (doc_id) left join k on k.node = d.doc_id
"""
