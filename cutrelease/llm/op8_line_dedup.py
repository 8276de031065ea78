"""Line dedup as an exact set-similarity join.

A line is the set of its words (runs of other than \\x20 and \\x09-\\x0D, A-Z lower-cased). A line goes if an earlier
one, by doc_id and then by position, has a Jaccard similarity of 0.8 or more, whether that one goes too or not; so the
result does not depend on the order of work. Lines of equal sets are one class, held by its first line. For the others
each class orders its words by rarity, counted over all documents, and classes meet that share a word of their
prefixes, if lengths and the words that can still follow allow the similarity; long lists of a word are split by the next
word that both can have. A parity sketch of about a bit a
word bounds the symmetric difference from below, which drops most of the rest. What remains joins classes into coarse groups, in which
full word sets decide, in blocks, as products of 0/1 matrices. No pair is a row: a task gives each class's earliest
similar line, and links that connect what it has compared.

Order of rarity: the rank of a word's bucket among 2^17 by its count, then its hash; any fixed order gives the same
result, so the buckets bound the broadcast without touching exactness.

A document is what its doc_id and text say: rows of one doc_id but other texts are other documents, in the order of a
hash of their texts, and a row that repeats both is the same document, whose lines go or stay in each. Rows of null
doc_id count as the last documents. Lines without words stay. Lines of up to three words can only be similar when
equal. Null texts have no lines and stay null. The stage drops a document that has lost all its words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import hashing as H
from .base import MemberFilter, bounded, checkpointed, join_hot, map_groups, map_texts, read_table, tidied, written
from .graph import components, spread
from .op6_super_minhash import in_blocks

NUMERATOR, DENOMINATOR = 4, 5
BUCKETS = 1 << 17
#: Postings that meet at once. Longer lists of a word are split by the next common word; those that stay longer are cut in
#: blocks that meet in pairs.
POSTINGS = 512
#: Lines of more words are split by their numbers of words instead: they would have too many pairs of words.
WIDE = 160
SET_BLOCK, SET_BLOCK_WORDS = 384, 1 << 20
#: Postings that a task holds in one go, unless the lists of a bucket ask for more, and pairs that it compares; it packs
#: as many postings before it deals them.
TOGETHER, PAIRS = 1 << 18, 1 << 19
MOST_WIDTH, MOST_TASKS = 32, 20_000


class Lines:
    """Words of all lines of some texts: one entry for each different word of a line with words."""

    def __init__(self, texts: pa.Array, ranks: np.ndarray | None = None):
        """Words of a line are in the order of their buckets' ranks, then of their hashes; of hashes alone without."""
        raw, ends = H.joined(texts)
        feeds = np.flatnonzero(np.frombuffer(raw, dtype=np.uint8) == 10)
        hashes, starts, _ = H.words(raw)
        words_of = np.diff(np.concatenate(([0], np.searchsorted(starts, feeds), [len(starts)])))
        line = np.repeat(np.arange(len(words_of)), words_of)
        self.text_of = np.searchsorted(ends, np.append(feeds, len(raw)))
        self.number_of = np.arange(len(self.text_of)) - np.searchsorted(self.text_of, self.text_of)
        rank = np.zeros(len(hashes), np.int64) if ranks is None else ranks[bucket(hashes)]
        key = (line.astype(np.uint64) << np.uint64(41)) | (rank.astype(np.uint64) << np.uint64(24)) | (hashes >> np.uint64(40))
        order = np.argsort(key)
        hashes_, key = hashes[order], key[order]
        tied = key[1:] == key[:-1]
        same = tied & (hashes_[1:] == hashes_[:-1])
        if len(words_of) >= 1 << 23 or (tied != same).any():  # what the key cuts off decides
            order = np.lexsort((hashes, rank, line))
            hashes_ = hashes[order]
            same = (hashes_[1:] == hashes_[:-1]) & (line[order[1:]] == line[order[:-1]])
        keep = np.concatenate(([True], ~same)) if len(order) else np.zeros(0, bool)
        self.words, line = hashes_[keep], line[order][keep]
        self.starts = np.flatnonzero(np.concatenate(([True], line[1:] != line[:-1]))) if len(line) else np.zeros(0, np.int64)
        self.lines = line[self.starts]
        self.sizes = np.diff(np.concatenate((self.starts, [len(line)])))
        with np.errstate(over="ignore"):
            salted = [H.mix(self.words, s) for s in (21, 22)]
            names = [np.add.reduceat(s, self.starts) if len(line) else s for s in salted]
        self.name_a, self.name_b = H.mix(names[0] ^ self.sizes.astype(np.uint64), 23), names[1]

    def sketches(self, some: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(words of 64 bits, number of them for each line) of parity sketches: each word of a line flips one bit."""
        sizes = self.sizes[some]
        widths = sketch_width(sizes)
        places = np.repeat(self.starts[some], sizes) + (np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes))
        bit = (H.mix(self.words[places], 24) % np.repeat((widths * 64).astype(np.uint64), sizes)).astype(np.int64)
        out = np.zeros(int(widths.sum()), dtype=np.uint64)
        at = np.repeat(np.cumsum(widths) - widths, sizes) + (bit >> 6)
        np.bitwise_xor.at(out, at, np.uint64(1) << (bit & 63).astype(np.uint64))
        return out, widths


def sketch_width(sizes: np.ndarray) -> np.ndarray:
    """64-bit words of a sketch: the power of two that holds a bit a word, at most MOST_WIDTH."""
    return np.minimum(1 << np.ceil(np.log2(np.maximum(np.asarray(sizes), 64) / 64)).astype(np.int64), MOST_WIDTH)


def as_binary(halves: np.ndarray, lengths: np.ndarray, some: np.ndarray) -> pa.Array:
    """Runs of the given numbers of 32-bit values where `some` says so, else null."""
    every = np.zeros(len(some), dtype=np.int32)
    every[some] = 4 * lengths
    ends = np.concatenate(([0], np.cumsum(every))).astype(np.int32)
    valid = pa.py_buffer(np.packbits(some, bitorder="little").tobytes())
    return pa.Array.from_buffers(pa.binary(), len(some), [valid, pa.py_buffer(ends), pa.py_buffer(halves)])


def brief(words: np.ndarray) -> np.ndarray:
    """32 bits of a word's hash, to join on: words that share them only make more candidates."""
    return (H.mix(words, 26) >> np.uint64(32)).astype(np.uint32).view(np.int32)


def bucket(hashes: np.ndarray) -> np.ndarray:
    return (H.mix(hashes, 25) & np.uint64(BUCKETS - 1)).astype(np.int64)


def bucket_ranks(docs: DataFrame) -> np.ndarray:
    """Place of each bucket by the occurrences of its words over all documents, the rarest first."""

    def count(batches):
        total = np.zeros(BUCKETS, dtype=np.int64)
        for batch in batches:
            for part in bounded(batch, "text"):
                total += np.bincount(bucket(H.words(H.joined(part.column(0))[0])[0]), minlength=BUCKETS)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], names=["bucket", "n"])

    rows = docs.select("text").mapInArrow(tidied(count), "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros(BUCKETS, dtype=np.int64)
    counts[rows.column("bucket").to_numpy()] = rows.column("n").to_numpy()
    ranks = np.empty(BUCKETS, dtype=np.int32)
    ranks[np.argsort(counts, kind="stable")] = np.arange(BUCKETS, dtype=np.int32)
    return ranks


def needed(size):
    """Words that two sets of `size` words in all share at least, times nothing: ceil of 4/9 of the sum."""
    return -(-NUMERATOR * size // (NUMERATOR + DENOMINATOR))


def prefix_length(size: np.ndarray) -> np.ndarray:
    """Words that a similar line shares one of; none of lines that can only be similar when equal."""
    return np.where(size > 3, size - -(-NUMERATOR * size // DENOMINATOR) + 1, 0)


def stored_length(size: np.ndarray) -> np.ndarray:
    """Words kept of a line: its prefix and one more, where a similar line's second common word lies at the latest."""
    return np.where(size > 3, prefix_length(size) + 1, 0)


LINE = "name_a long, name_b long, doc_id long, text_key long, line int, n int, detail binary"


def keyed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "text", F.xxhash64("text").alias("text_key"))


def place():
    """What orders lines: their document's doc_id, nulls last, its text and the line's number."""
    return F.struct(F.col("doc_id").isNull().alias("late"), F.coalesce("doc_id", F.lit(0)).alias("doc_id"), "text_key", "line")


def lines_of(docs: DataFrame, ranks) -> DataFrame:
    """One row for each line with words: name of its set of words, place, and their number; of those of one name in a
    batch, one has the detail too: the words of its sketch, 64 bits each, and then of its prefix and the word after it, 32 bits each."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            lines = Lines(batch.column("text"), ranks.value)
            order = np.lexsort((lines.name_b, lines.name_a))
            a, b = lines.name_a[order], lines.name_b[order]
            once = np.zeros(len(order), dtype=bool)
            once[order[np.concatenate(([True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])))] if len(order) else order] = True
            some, sizes = np.flatnonzero(once), lines.sizes[once]
            taken = stored_length(sizes)
            places = np.repeat(lines.starts[some], taken) + (np.arange(taken.sum()) - np.repeat(np.cumsum(taken) - taken, taken))
            bits, widths = lines.sketches(some)
            # 32-bit halves of the sketches and the prefixes, in turn
            halves = np.empty(int(2 * widths.sum() + taken.sum()), dtype=np.int32)
            length = 2 * widths + taken
            of_bits = np.repeat(np.cumsum(length) - length, 2 * widths) + (np.arange(2 * len(bits)) - np.repeat(2 * (np.cumsum(widths) - widths), 2 * widths))
            halves[of_bits] = bits.view(np.int32)
            halves[np.repeat(np.cumsum(length) - taken, taken) + (np.arange(taken.sum()) - np.repeat(np.cumsum(taken) - taken, taken))] = brief(lines.words[places])
            text = pa.array(lines.text_of[lines.lines])
            return {
                "name_a": H.signed(lines.name_a), "name_b": H.signed(lines.name_b), "doc_id": batch.column("doc_id").take(text), "text_key": batch.column("text_key").take(text),
                "line": lines.number_of[lines.lines], "n": lines.sizes, "detail": as_binary(halves, length, once),
            }

        return work

    return map_texts(keyed(docs), ["doc_id", "text", "text_key"], LINE, make)


class Postings:
    """Rows of lists: name of a class, its number of words, the place of the list's word in its prefix, its sketch."""

    def __init__(self, name: np.ndarray, n_at: np.ndarray, bits: np.ndarray, width: np.ndarray):
        self.name, self.n, self.at, self.bits, self.width = name, n_at // 4096, n_at % 4096, bits, width
        self.first = np.cumsum(width) - width

    @classmethod
    def of(cls, batch: pa.RecordBatch) -> Postings:
        lists = batch.column("sketch")
        return cls(batch.column("name").to_numpy(), batch.column("n_at").to_numpy(), lists.flatten().to_numpy().view(np.uint64), np.diff(lists.offsets.to_numpy()).astype(np.int64))

    def alike(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The length bound."""
        return NUMERATOR * np.maximum(self.n[a], self.n[b]) <= DENOMINATOR * np.minimum(self.n[a], self.n[b])

    def able(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The position bound, for the list of the first word that both have: nothing before it is common."""
        n_a, n_b, at_a, at_b = self.n[a], self.n[b], self.at[a], self.at[b]
        return np.minimum(n_a - at_a, n_b - at_b) >= needed(n_a + n_b)

    def differ(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Bits in which the sketches differ, at most the words in which the lines do. The wider of two is folded."""
        out = np.zeros(len(a), dtype=np.int64)
        kinds = self.width[a] * 64 + self.width[b]
        for kind in np.unique(kinds):
            some = np.flatnonzero(kinds == kind)
            for low in range(0, len(some), 1 << 16):
                part = some[low : low + (1 << 16)]
                x, y = (self.bits[self.first[i[part]][:, None] + np.arange(w)] for i, w in ((a, kind // 64), (b, kind % 64)))
                width = min(x.shape[1], y.shape[1])
                x, y = (np.bitwise_xor.reduce(z.reshape(len(part), -1, width), axis=1) for z in (x, y))
                out[part] = np.bitwise_count(x ^ y).sum(1)
        return out

    def close(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Of pairs of rows, those that the sketches leave."""
        n = self.n[a] + self.n[b]
        return self.differ(a, b) <= n - 2 * needed(n)

    def linked(self, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
        """Links between names that connect the given pairs of rows: stars around the least names, so that lists of the
        same classes give the same links."""
        if not len(a):
            return []
        names, at = np.unique(np.concatenate((self.name[a], self.name[b])), return_inverse=True)
        label = spread(at[: len(a)], at[len(a) :], len(names))
        moved = np.flatnonzero(label != np.arange(len(names)))
        return list(zip(names[label[moved]].tolist(), names[moved].tolist(), strict=True))


def meet(batch: pa.RecordBatch) -> list[tuple]:
    """Links among postings of two blocks of one list."""
    rows = Postings.of(batch)
    lines = np.arange(len(rows.name))
    a, b = (np.repeat(lines, len(lines)), np.tile(lines, len(lines)))
    some = np.flatnonzero(a < b)
    a, b = a[some], b[some]
    some = rows.alike(a, b) & rows.able(a, b)
    a, b = a[some], b[some]
    some = rows.close(a, b)
    return rows.linked(a[some], b[some])


MET = "a long, b long, word long, n_at long, sketch array<long>"


def split_lists(word: np.ndarray, line: np.ndarray, at: np.ndarray, n: np.ndarray, count: np.ndarray, begins: np.ndarray, halves: np.ndarray):
    """(key, line, place) for postings of long lists, by the word and the next one that two lines may have in common: if
    these are the first two, nothing else before the second is. So that counts as if at the place before its own. Two lines
    of more than WIDE words meet by the word and the power of two of the longer one's words."""
    near, far = np.flatnonzero(n[line] <= WIDE * DENOMINATOR // NUMERATOR), np.flatnonzero(n[line] > WIDE)
    times = count[line[near]] - at[near]
    one = np.repeat(near, times)
    place = at[one] + np.arange(len(one)) - np.repeat(np.cumsum(times) - times, times)
    high = word.astype(np.int64) << 32
    pairs = H.mix((high[one] | halves[begins[line[one]] + place + 1].view(np.uint32).astype(np.int64)).view(np.uint64), 28)
    power = np.frexp(n[line[far]].astype(np.float64))[1].astype(np.int64)
    sizes = [H.mix((high[far] | x).view(np.uint64), 29) for x in (power, power + 1)]
    return np.concatenate((pairs, *sizes)).view(np.int64), np.concatenate((line[one], line[far], line[far])), np.concatenate((place, at[far], at[far]))


def dealt(classes: DataFrame, buckets: int, long=None) -> DataFrame:
    """bucket, rows: postings of the classes' prefix words, packed by the hash of the word. Many go in one row. With `long`,
    a broadcast of words in ascending order, the postings of these words only, in split lists."""

    def run(batches):
        held, rows = [], 0
        for batch in batches:
            count = prefix_length(batch.column("n").to_numpy())
            made = count if long is None else count * np.minimum(count + 1, prefix_length(np.array([WIDE * DENOMINATOR // NUMERATOR]))[0]) // 2 + count
            cuts = np.flatnonzero(np.diff(np.cumsum(made) // TOGETHER)) + 1
            for i, j in zip([0, *cuts.tolist()], [*cuts.tolist(), len(made)], strict=True):
                held.append(batch.slice(i, j - i))
                rows += int(made[i:j].sum())
                if rows >= TOGETHER:
                    yield packed(held)
                    held, rows = [], 0
        if held:
            yield packed(held)

    def packed(held):
        batch = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
        n = batch.column("n").to_numpy().astype(np.int64)
        count, width = prefix_length(n), sketch_width(n)
        length = 2 * width + stored_length(n)
        detail = batch.column("detail")
        halves = np.frombuffer(detail.buffers()[2], dtype=np.int32)[np.frombuffer(detail.buffers()[1], dtype=np.int32)[detail.offset] // 4 :]
        line = np.repeat(np.arange(len(count)), count)
        at = np.arange(len(line)) - np.repeat(np.cumsum(count) - count, count)
        first = np.cumsum(length) - length
        word = halves[(first + 2 * width)[line] + at]
        if long is not None:
            some = np.flatnonzero(long.value[np.minimum(np.searchsorted(long.value, word), len(long.value) - 1)] == word)
            word, line, at = split_lists(word[some], line[some], at[some], n, count, first + 2 * width, halves)
        n_at = n[line] * 4096 + np.minimum(at, 4095)
        name, kind = batch.column("name_a").to_numpy()[line], width[line]
        bucket_of = (H.mix(word.astype(np.int64).view(np.uint64), 27) % np.uint64(buckets)).astype(np.int64)
        # postings of one bucket and sketch width are one blob of whole 64-bit columns
        kinds = bucket_of * (MOST_WIDTH + 1) + kind
        order = np.argsort(kinds, kind="stable")
        cuts = np.flatnonzero(np.concatenate(([True], np.diff(kinds[order]) != 0))).tolist() if len(order) else []
        out, at_bucket = [], []
        for i, j in zip(cuts, [*cuts, len(order)][1:], strict=True):
            some = order[i:j]
            w = int(kind[some[0]])
            bits = halves[first[line[some]][:, None] + np.arange(2 * w)].view(np.int64)
            out.append(np.column_stack((word[some], name[some], n_at[some], bits)).tobytes())
            at_bucket.append(int(bucket_of[some[0]]) * (MOST_WIDTH + 1) + w)
        return pa.RecordBatch.from_arrays([pa.array(at_bucket, pa.int64()), pa.array(out, pa.binary())], names=["kind", "rows"])

    blobs = classes.select("name_a", "n", "detail").mapInArrow(tidied(run), "kind long, rows binary")
    return blobs.select(F.floor(F.col("kind") / (MOST_WIDTH + 1)).alias("bucket"), (F.col("kind") % (MOST_WIDTH + 1)).alias("width"), "rows")


class Held:
    """Postings of one bucket, gathered."""

    def __init__(self):
        self.parts, self.rows = [], 0

    def add(self, width: int, raw: pa.Buffer) -> None:
        table = np.frombuffer(raw, dtype=np.int64).reshape(-1, 3 + width)
        self.parts.append(table)
        self.rows += len(table)

    def joined(self):
        """(word, name, n_at, bits, width), by word and then by number of words."""
        head = np.concatenate([p[:, :3] for p in self.parts])
        width = np.concatenate([np.full(len(p), p.shape[1] - 3) for p in self.parts])
        bits, first = np.concatenate([p[:, 3:].ravel() for p in self.parts]).view(np.uint64), np.cumsum(width) - width
        order = np.lexsort((head[:, 2], head[:, 0]))
        width_ = width[order]
        places = np.repeat(first[order], width_) + (np.arange(len(bits)) - np.repeat(np.cumsum(width_) - width_, width_))
        return head[order, 0], head[order, 1], head[order, 2], bits[places], width_


def candidate_links(classes: DataFrame, buckets: int, split=None) -> DataFrame:
    """a, b: links between classes that the bounds leave, as few as connect each list of postings; and, with a = -1, words
    of long lists, b the number of postings that they have once split. With `split`, a broadcast of such words, links of
    their split lists; and, with a = -1, the postings of those that are still long as they are (b is the class)."""

    def run(batches):
        held, now, long = Held(), None, np.zeros(0, np.int64)
        for batch in batches:
            for bucket_, width, raw in zip(*(c.to_pylist() for c in batch.columns[:2]), batch.column("rows"), strict=True):
                if bucket_ != now:
                    yield from closed(held, long)
                    held, now, long = Held(), bucket_, np.zeros(0, np.int64)
                    least = TOGETHER * 4
                held.add(width, raw.as_buffer())
                if held.rows > least:  # long lists pass on, so that what is held stays bounded
                    word, name, n_at, bits, sizes = held.joined()
                    values, counts = np.unique(word, return_counts=True)
                    long = np.union1d(long, values[counts > 4 * POSTINGS])
                    yield passed(word, name, n_at, bits, sizes, gone := np.isin(word, long))
                    held = Held()
                    left = ~gone
                    wide = np.repeat(left, sizes)
                    restored(held, word[left], name[left], n_at[left], bits[wide], sizes[left])
                    least = max(least, 2 * held.rows)
        yield from closed(held, long)

    def restored(held, word, name, n_at, bits, sizes):
        first = np.cumsum(sizes) - sizes
        for w in np.unique(sizes).tolist():
            some = np.flatnonzero(sizes == w)
            held.parts.append(np.column_stack((word[some], name[some], n_at[some], bits[first[some][:, None] + np.arange(w)].view(np.int64))))
            held.rows += len(some)

    def passed(word, name, n_at, bits, sizes, some):
        if split is None:
            n, at = n_at[some] // 4096, n_at[some] % 4096
            words, place = np.unique(word[some], return_inverse=True)
            made = np.where(n <= WIDE * DENOMINATOR // NUMERATOR, prefix_length(n) - at, 0) + 2 * (n > WIDE)
            k = len(words)
            return pa.RecordBatch.from_arrays([pa.array(np.full(k, -1)), pa.array(np.bincount(place, made, k).astype(np.int64)), pa.array(words), pa.array(np.zeros(k, np.int64)), pa.nulls(k, pa.list_(pa.int64()))], names=["a", "b", "word", "n_at", "sketch"])
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes[some]))).astype(np.int32)), pa.array(bits[np.repeat(some, sizes)].view(np.int64)))
        return pa.RecordBatch.from_arrays([pa.array(np.full(int(some.sum()), -1)), pa.array(name[some]), pa.array(word[some]), pa.array(n_at[some]), lists], names=["a", "b", "word", "n_at", "sketch"])

    def closed(held, long):
        if not held.rows:
            return
        word, name, n_at, bits, sizes = held.joined()
        starts = np.flatnonzero(np.concatenate(([True], word[1:] != word[:-1])))
        size = np.diff(np.concatenate((starts, [len(word)])))
        often = np.repeat(size, size) > POSTINGS
        often |= np.isin(word, long)
        rows = Postings(name, n_at, bits, sizes)
        # lists are in the order of lengths: once too long, all that follow are
        left, found, met, pairs, distance = np.flatnonzero(~often), [np.zeros((2, 0), np.int64)], [], 0, 1
        while len(left) or met:
            left = left[left + distance < len(word)]
            left = left[word[left] == word[left + distance]]
            left = left[rows.alike(left, left + distance)]
            fits = left[rows.able(left, left + distance)]
            met.append(np.stack((fits, fits + distance)))
            pairs, distance = pairs + len(fits), distance + 1
            if pairs > PAIRS or not len(left):
                both = np.concatenate(met, axis=1)
                found.append(both[:, rows.close(*both)])
                met, pairs = [], 0
        links = rows.linked(*np.concatenate(found, axis=1))
        n = len(links)
        a, b = (pa.array([x[k] for x in links], pa.int64()) for k in (0, 1))
        yield pa.RecordBatch.from_arrays([a, b, pa.nulls(n, pa.int64()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.list_(pa.int64()))], names=["a", "b", "word", "n_at", "sketch"])
        if often.any():
            yield passed(word, name, n_at, bits, sizes, often)

    return dealt(classes, buckets, split).repartition(min(buckets, MOST_TASKS), "bucket").sortWithinPartitions("bucket").mapInArrow(tidied(run), MET)


def removals(docs: DataFrame) -> DataFrame:
    """late, doc_id, text_key and removed (lines from 0, ascending) of documents with a line that has an earlier similar
    one."""
    sc = docs.sparkSession.sparkContext
    lines = written(lines_of(docs, sc.broadcast(bucket_ranks(docs))), "lines")
    named = lines.groupBy("name_a", "name_b").agg(F.min(place()).alias("first"), F.first("n").alias("n"), F.count(F.lit(1)).alias("lines"), F.first("detail", True).alias("detail"))
    classes = written(named, "line-classes")
    # a fifth of a line's words, and one more at most
    total = classes.agg(F.coalesce(F.sum(F.floor(F.col("n") / 5) + 1), F.lit(0)), F.coalesce(F.sum("lines"), F.lit(0))).first()
    met = checkpointed(candidate_links(classes, max(1, -(-int(total[0]) // TOGETHER))))
    links = met.where("n_at is null").select("a", "b")
    # words with long lists: their postings meet in lists by another word
    frequent = met.where("n_at is not null").groupBy("word").agg(F.sum("b").alias("made")).toArrow()
    if frequent.num_rows:
        words = sc.broadcast(np.sort(frequent.column("word").to_numpy()).astype(np.int32))
        met = checkpointed(candidate_links(classes, max(1, -(-int(frequent.column("made").to_numpy().sum()) // TOGETHER)), words))
        links = links.unionByName(met.where("n_at is null").select("a", "b"))
    # lists that are still long meet in blocks
    long = met.where("sketch is not null").select("word", F.col("b").alias("name"), "n_at", "sketch")
    lengths = long.groupBy("word").agg(F.count(F.lit(1)).alias("postings"))
    parts = in_blocks(long.join(lengths, "word"), "word", "name", F.ceil(F.col("postings") / POSTINGS))
    in_long = map_groups(parts.select("part", "name", "n_at", "sketch"), "part", "a long, b long", meet)
    groups = components(links.unionByName(in_long))
    roots = groups.select(F.col("component").alias("name_a"), F.col("component").alias("group")).distinct()
    members = groups.select(F.col("node").alias("name_a"), F.col("component").alias("group")).unionByName(roots)
    members = classes.select("name_a", "name_b", "first", "n").join(members, "name_a")
    sizes = members.groupBy("group").agg(F.count(F.lit(1)).alias("members"), F.sum("n").alias("words"))
    members = checkpointed(members.join(sizes, "group"))
    sets = word_sets(docs, members).groupBy("name_a", "name_b").agg(F.first("words").alias("set"))
    blocks = F.greatest(F.ceil(F.col("members") / SET_BLOCK), F.ceil(F.col("words") / SET_BLOCK_WORDS))
    met_sets = in_blocks(members.join(sets, ["name_a", "name_b"]), "group", "name_a", blocks)
    earliest = map_groups(met_sets.select("part", "name_a", "name_b", "first.*", "set"), "part", "name_a long, name_b long, late boolean, doc_id long, text_key long, line int", earliest_similar)
    earliest = earliest.groupBy("name_a", "name_b").agg(F.min(F.struct("late", "doc_id", "text_key", "line")).alias("other"))
    decided = classes.select("name_a", "name_b", "first", "lines").join(earliest, ["name_a", "name_b"], "left").where("lines > 1 or other is not null")
    decided = decided.select("name_a", "name_b", F.least("first", F.coalesce("other", "first")).alias("first"), "lines")
    every = join_hot(lines.select("name_a", "name_b", place().alias("place")), checkpointed(decided), ["name_a", "name_b"], F.col("lines"), int(total[1]))
    gone = every.where(F.col("place") > F.col("first")).select("place.*")
    return gone.groupBy("late", "doc_id", "text_key").agg(F.array_sort(F.collect_set("line")).alias("removed"))


def earliest_similar(batch: pa.RecordBatch) -> list[tuple]:
    """For each class of a block the earliest first line among classes similar to it."""
    from .op6_super_minhash import similar

    keys = list(zip(batch.column("name_a").to_pylist(), batch.column("name_b").to_pylist(), strict=True))
    places = list(zip(*(batch.column(c).to_pylist() for c in ("late", "doc_id", "text_key", "line")), strict=True))
    order = sorted(range(len(keys)), key=lambda i: places[i])
    linked = similar([np.frombuffer(b, dtype=np.uint64) for b in batch.column("set").to_pylist()], NUMERATOR, DENOMINATOR)[order][:, order]
    first = linked.argmax(0)
    got = np.flatnonzero(linked.any(0))
    return [(*keys[order[k]], *places[order[first[k]]]) for k in got if first[k] < k]


def word_sets(docs: DataFrame, members: DataFrame) -> DataFrame:
    """Full word sets of the members' lines, from the documents that hold the first ones; the filters let a few others
    pass."""
    sc = docs.sparkSession.sparkContext
    holders = sc.broadcast(MemberFilter.of(members.select("first.text_key")))
    wanted = sc.broadcast(MemberFilter.of(members.select("name_a")))

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            batch = batch.filter(pa.array(holders.value.may_hold(batch.column("text_key").to_numpy().view(np.uint64))))
            lines = Lines(batch.column("text"))
            some = np.flatnonzero(wanted.value.may_hold(lines.name_a))
            if len(some):
                some = some[np.unique(np.stack((lines.name_a[some], lines.name_b[some])), axis=1, return_index=True)[1]]
            ends = lines.starts + lines.sizes
            return {"name_a": H.signed(lines.name_a[some]), "name_b": H.signed(lines.name_b[some]), "words": [lines.words[lines.starts[i] : ends[i]].tobytes() for i in some]}

        return work

    return map_texts(keyed(docs), ["text", "text_key"], "name_a long, name_b long, words binary", make)


def with_removed(docs: DataFrame, rows: DataFrame | None = None) -> DataFrame:
    """The rows with `__removed`, the lines that go, null where none does. `rows` may have other columns than the
    documents, if `__key` is the hash of the text."""
    gone = removals(docs).withColumnsRenamed({"late": "__late", "doc_id": "__id", "text_key": "__text", "removed": "__removed"})
    rows = docs.withColumn("__key", F.xxhash64("text")) if rows is None else rows
    same = (F.col("doc_id").isNull() == F.col("__late")) & (F.coalesce("doc_id", F.lit(0)) == F.col("__id")) & (F.col("__key") == F.col("__text"))
    return rows.join(gone, same, "left").drop("__late", "__id", "__key", "__text")


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed and the numbers of the lines removed."""
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    lines = F.coalesce(F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) + 1, F.lit(0)).cast("long")
    rows = with_removed(docs, docs.select("doc_id", lines.alias("n_lines"), F.xxhash64("text").alias("__key")))
    gone = F.coalesce("__removed", F.array().cast("array<int>"))
    return rows.select("doc_id", "n_lines", F.size(gone).cast("long").alias("n_removed"), F.array_join(gone.cast("array<string>"), ",").alias("removed"))


def stage_line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents without their removed lines, but for those that lose all their words; n_chars follows the text."""
    joined = with_removed(docs)
    parts = F.split("text", "\n", -1)
    left = F.array_join(F.filter(F.transform(parts, lambda x, i: F.when(~F.array_contains("__removed", i.cast("int")), x)), lambda x: x.isNotNull()), "\n")
    text = F.when(F.col("__removed").isNull(), F.col("text")).otherwise(left)
    changed = {"text": text}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col("__removed").isNull(), F.col("n_chars")).otherwise(F.length(left).cast("long"))
    done = joined.withColumns(changed).where(F.col("__removed").isNull() | F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    return done.select(*docs.columns)
