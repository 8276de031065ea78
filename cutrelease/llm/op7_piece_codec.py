"""SentencePiece encoding by streaming Viterbi, and decoding.

A merge-ordered piece model accepts a segmentation if, and only if, each two neighbouring pieces are what merging gives
for the two together. So the path score is all or nothing: a piece that ends at a position extends the one path that
ends where it begins if the two pieces are compatible. Every position has one surviving path; only positions within
the longest piece of the front can be built on, and when the paths of all these run through one boundary, the ids
before it are committed and forgotten. Runs of spaces, whose pieces share one score, are merged in score order as the
model says, since equal scores break the argument.

Words repeat, so ids of short units (spaces and what follows, which no piece crosses) are remembered, boundedly.
Null and empty texts have no ids and decode to the empty text. Bytes that no piece covers become byte pieces.
"""

from __future__ import annotations

import hashlib
import heapq
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .base import map_texts, read_table, tidied

MARK = "▁"
REMEMBERED_UNITS, REMEMBERED_PAIRS, SHORT = 800_000, 1_000_000, 48
#: After so many characters a long unit looks for a boundary to commit.
COMMIT_EVERY = 64


class PieceModel:
    def __init__(self, path: str):
        from sentencepiece import sentencepiece_model_pb2

        proto = sentencepiece_model_pb2.ModelProto()
        with open(path, "rb") as f:
            proto.ParseFromString(f.read())
        kinds = proto.ModelProto if hasattr(proto, "ModelProto") else sentencepiece_model_pb2.ModelProto
        self.dummy_prefix = proto.normalizer_spec.add_dummy_prefix
        self.ids: dict[str, int] = {}
        self.score: dict[str, float] = {}
        self.byte_ids = [0] * 256
        self.raw: list[bytes] = []
        for i, piece in enumerate(proto.pieces):
            if piece.type == kinds.SentencePiece.BYTE:
                self.byte_ids[int(piece.piece[3:5], 16)] = i
                self.raw.append(bytes([int(piece.piece[3:5], 16)]))
            elif piece.type in (kinds.SentencePiece.CONTROL, kinds.SentencePiece.UNKNOWN):
                self.raw.append(b"")
            else:
                self.ids[piece.piece], self.score[piece.piece] = i, piece.score
                self.raw.append(piece.piece.replace(MARK, " ").encode())
        self.longest = max(map(len, self.ids))
        crossing = [p for p in self.ids if MARK in p.lstrip(MARK)]
        if crossing:
            raise ValueError("pieces cross words")
        # a line feed that is no part of a piece ends a unit too
        feed = "" if any("\n" in p for p in self.ids) else "\n"
        self.units = re.compile(f"{feed}|{MARK}*[^{MARK}{feed}]+|{MARK}+" if feed else f"{MARK}*[^{MARK}]+|{MARK}+")
        self.pairs: dict[str, dict[str, bool]] = {}
        self.n_pairs = 0
        self.unit_known: dict[str, bytes] = {}
        self.whole = {p for p in self.ids if self.merged(p) == [p]}
        self.tree: dict = {}
        for p in self.whole:
            node = self.tree
            for letter in p:
                step = node.setdefault(letter, [{}, None])
                node = step[0]
            step[1] = p

    def merged(self, text: str) -> list[str]:
        """Merging in score order, the leftmost first; for pairs of pieces and runs of spaces."""
        symbols, score = list(text), self.score
        after, before = [*range(1, len(symbols)), -1], [*range(-1, len(symbols) - 1)]
        heap = [(-score[p], i, len(p)) for i in range(len(symbols) - 1) if (p := symbols[i] + symbols[i + 1]) in score]
        heapq.heapify(heap)
        while heap:
            _, i, size = heapq.heappop(heap)
            j = after[i] if symbols[i] else -1
            if j < 0 or len(symbols[i]) + len(symbols[j]) != size:
                continue
            symbols[i] += symbols[j]
            symbols[j] = ""
            after[i] = after[j]
            if after[i] >= 0:
                before[after[i]] = i
                if (p := symbols[i] + symbols[after[i]]) in score:
                    heapq.heappush(heap, (-score[p], i, len(p)))
            if before[i] >= 0 and (p := symbols[before[i]] + symbols[i]) in score:
                heapq.heappush(heap, (-score[p], before[i], len(p)))
        return [s for s in symbols if s]

    def compatible(self, left: str, right: str) -> bool:
        """Whether merging leaves the two as they are."""
        if left + right in self.whole:
            known = False
        else:
            known = self.merged(left + right) == [left, right]
        if self.n_pairs > REMEMBERED_PAIRS:
            self.pairs.clear()
            self.n_pairs = 0
        self.pairs.setdefault(left, {})[right] = known
        self.n_pairs += 1
        return known

    def stream(self, text: str) -> Iterator[list[str]]:
        """Committed pieces of a unit, in order; a character that is no piece is given as it is."""
        size, longest, whole, root, pairs = len(text), self.longest, self.whole, self.tree, self.pairs
        # last[i]: the piece that ends at base + i on the path that survives there, or None
        base, last = 0, ["", *[None] * COMMIT_EVERY]
        for start in range(size):
            at = start - base
            if at + longest >= len(last):
                last += [None] * COMMIT_EVERY
            left = last[at]
            if left is not None:
                suits = pairs.get(left) or {}
                free = left not in whole
                node, k = root, at
                for letter in text[start : start + longest]:
                    step = node.get(letter)
                    if step is None:
                        break
                    k += 1
                    node, piece = step
                    if piece is not None and last[k] is None:
                        known = True if free else suits.get(piece)
                        if known if known is not None else self.compatible(left, piece):
                            last[k] = piece
                if last[at + 1] is None and text[start] not in whole:
                    last[at + 1] = text[start]
            if at >= COMMIT_EVERY:
                fronts = {k for k in range(at + 1, min(at + longest, size - base) + 1) if last[k] is not None}
                while len(fronts) > 1:
                    most = max(fronts)
                    fronts.discard(most)
                    fronts.add(most - len(last[most]))
                one = fronts.pop()
                if one > 0:
                    yield self._path(last, one)
                    base, last = base + one, last[one:]
        yield self._path(last, size - base)

    @staticmethod
    def _path(last: list, at: int) -> list[str]:
        out = []
        while at > 0:
            out.append(last[at])
            at -= len(last[at])
        return out[::-1]

    def ids_of(self, pieces: list[str]) -> list[int]:
        out: list[int] = []
        for p in pieces:
            i = self.ids.get(p)
            if i is None:
                out += [self.byte_ids[b] for b in p.encode("utf-8", "surrogatepass")]
            else:
                out.append(i)
        return out

    def unit(self, unit: str) -> bytes:
        if unit.startswith(MARK * 2):
            pieces = self.merged(unit)
            return np.array(self.ids_of(pieces), dtype=np.int32).tobytes()
        return b"".join(np.array(self.ids_of(some), dtype=np.int32).tobytes() for some in self.stream(unit))

    def encode(self, text: str | None) -> np.ndarray:
        """Ids of a whole text."""
        if not text:
            return np.zeros(0, dtype=np.int32)
        marked = ((" " if self.dummy_prefix else "") + text).replace(" ", MARK)
        known = self.unit_known
        if len(known) > REMEMBERED_UNITS:
            known.clear()
        out = []
        for unit in self.units.findall(marked):
            got = known.get(unit)
            if got is None:
                got = self.unit(unit)
                if len(unit) <= SHORT:
                    known[unit] = got
            out.append(got)
        return np.frombuffer(b"".join(out), dtype=np.int32)

    def forget(self) -> None:
        """Gives up what is only remembered: the workers of a session live on."""
        self.unit_known.clear()
        self.pairs.clear()
        self.n_pairs = 0

    def decode(self, ids) -> str:
        """The text of ids; bytes that are no UTF-8 become U+FFFD."""
        raw = self.raw
        text = b"".join([raw[i] for i in (ids.tolist() if isinstance(ids, np.ndarray) else ids)]).decode("utf-8", "replace")
        return text[1:] if self.dummy_prefix and text.startswith(" ") else text


_MODELS: dict[str, PieceModel] = {}


def model(name: str) -> PieceModel:
    if name not in _MODELS:
        from cutrelease import _tokenizer_assets

        _MODELS[name] = PieceModel(_tokenizer_assets.path(name) if "/" not in name else name)
    return _MODELS[name]


def encode_documents(docs: DataFrame, vocabulary: str = "piece_bpe_32k.model") -> DataFrame:
    """All columns of `docs` and `piece_ids`, the ids of the whole text. A column of that name is replaced. What a task
    remembers goes with it: the workers of other stages share its memory."""
    kept = [c for c in docs.columns if c != "piece_ids"]
    schema = T.StructType([*docs.select(*kept).schema.fields, T.StructField("piece_ids", T.ArrayType(T.IntegerType()))])

    def make():
        codec = model(vocabulary)
        return lambda batch: {c: batch.column(c) for c in kept} | {"piece_ids": [codec.encode(t) for t in batch.column("text").to_pylist()]}

    return map_texts(docs, kept, schema, make, done=lambda: model(vocabulary).forget())


def decode_documents(encoded: DataFrame, vocabulary: str = "piece_bpe_32k.model") -> DataFrame:
    """doc_id and the text that `piece_ids` stand for; null ids give null."""

    def decode(batches):
        codec = model(vocabulary)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([None if i is None else codec.decode(i) for i in batch.column("piece_ids").to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "piece_ids").mapInArrow(tidied(decode), "doc_id long, text string")


def codec_digest(docs: DataFrame, vocabulary: str = "piece_bpe_32k.model") -> DataFrame:
    """Encodes and decodes in one pass and keeps digests only."""

    def make():
        codec = model(vocabulary)

        def work(batch: pa.RecordBatch) -> dict:
            texts = batch.column("text").to_pylist()
            ids = [codec.encode(t) for t in texts]
            back = [codec.decode(i) for i in ids]
            return {
                "doc_id": batch.column("doc_id"),
                "n_ids": [len(i) for i in ids],
                "ids_sha256": [hashlib.sha256(i.astype("<i4").tobytes()).hexdigest() for i in ids],
                "text_sha256": [hashlib.sha256(b.encode("utf-8", "surrogatepass")).hexdigest() for b in back],
                "round_trip": [b == (t or "") for b, t in zip(back, texts, strict=True)],
            }

        return work

    return map_texts(docs, ["doc_id", "text"], "doc_id long, n_ids long, ids_sha256 string, text_sha256 string, round_trip boolean", make)


def op7_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return codec_digest(read_table(spark, sf_dir, "documents"))


def stage_encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their ids and their number."""
    return encode_documents(docs).withColumn("n_pieces", F.size("piece_ids").cast("long"))
