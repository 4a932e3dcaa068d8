"""Vector bin packing of token runs into training sequences (operator 5).

A sequence has limits on tokens, on segments and on loss-bearing tokens (those of items that bear loss, less a piece's
first, which has no predecessor). Items wait in a pool; the open sequence takes the item whose demand has the greatest dot
product with what is left of the limits, each dimension scaled by its limit. Where nothing fits whole, an item is cut to
fill the rest. A sequence that must close early, and a task's last one, is cut down to powers of two, so no sequence needs
padding.

Which rows bear loss is a column: in instruction data those of the answering role, so that the limit (``INSTRUCTION_LOSS``)
decides which turns share a sequence. Plain text bears loss everywhere; there the limit is that on tokens.

Each task packs its own partition in one pass, in memory bounded by the pool's items and tokens; there is no shuffle, and a lost task gives
the same sequences again. Defined results: null or empty text is its end token alone; repeated rows are packed as often
as they occur; null ids stay null; an empty table gives no rows.
"""

from __future__ import annotations

import gc
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.llm.bpe import vocabulary
from cellbound.llm.common import ship, slices, text_bytes, text_of

CAPACITY, SEGMENTS, LOSS = 2048, 256, 2048
#: Loss-bearing tokens of a sequence of instruction data.
INSTRUCTION_LOSS = 1024
END_ID = 1
#: An item is cut to fewer tokens only to fill a sequence.
LEAST_PIECE = 16
#: Items, and tokens of them, that wait for a place in each task.
POOL, POOL_TOKENS = 512, 1 << 20


class Packer:
    """Online packing of items (key, start, length, whether it bears loss) into sequences; finished ones come as lists of pieces."""

    def __init__(self, capacity: int = CAPACITY, segments: int = SEGMENTS, loss: int = LOSS, pool: int = POOL, pool_tokens: int = POOL_TOKENS):
        if capacity < 1 or segments < 1 or loss < 0:
            raise ValueError("a sequence needs room for a token")
        self.limits = np.array([capacity, segments, loss], np.float64)
        self.scale = np.maximum(self.limits, 1)
        self.capacity, self.pool, self.pool_tokens = capacity, pool, pool_tokens
        self.waiting: list[tuple[int, int, int, bool]] = []
        self.tokens = 0

    def add(self, key: int, start: int, length: int, bears: bool = True) -> Iterator[list[tuple[int, int, int]]]:
        if not bears or self.limits[2] >= self.capacity - 1:  # a full sequence of one piece
            while length >= self.capacity:
                yield [(key, start, self.capacity)]
                start, length = start + self.capacity, length - self.capacity
        if length:
            self.waiting.append((key, start, length, bears))
            self.tokens += length
        if len(self.waiting) >= self.pool or self.tokens > self.pool_tokens:
            yield from self.drain(len(self.waiting) // 2)

    def drain(self, leave: int = 0) -> Iterator[list[tuple[int, int, int]]]:
        """Pack until at most ``leave`` items wait, of at most half the tokens that may."""
        items = self.waiting
        size, bears = np.array([x[2] for x in items], np.float64), np.array([x[3] for x in items], np.float64)
        demand = np.stack([size, np.ones(len(items)), (size - 1) * bears], 1)
        scaled = demand / self.scale
        left, most = len(items), self.pool_tokens // 2 if leave else 0
        while left > leave or self.tokens > most and left:
            rest = self.limits.copy()
            pieces: list[tuple[int, int, int]] = []
            while left and rest[0] >= 1 and rest[1] >= 1:
                fits = (demand <= rest).all(1)
                score = np.where(fits, scaled @ (rest / self.scale), -1.0)
                i = int(score.argmax())
                if score[i] >= 0:
                    take = int(demand[i, 0])
                else:  # nothing fits whole: cut what gives most tokens
                    part = np.where(np.isinf(demand[:, 0]), 0, np.minimum(rest[0], np.where(bears > 0, rest[2] + 1, np.inf)))
                    part = np.minimum(part, np.where(np.isinf(demand[:, 0]), 0, demand[:, 0]))
                    i = int(np.lexsort((np.where(np.isinf(demand[:, 0]), -1, demand[:, 0]), part))[-1])
                    take = int(part[i])
                    if pieces and take < min(rest[0], LEAST_PIECE):  # little loss is left: crumbs would fill the segments
                        break
                key, start, length, bear = items[i]
                pieces.append((key, start, take))
                rest -= (take, 1, (take - 1) * bear)
                self.tokens -= take
                if take == length:
                    demand[i] = np.inf
                    left -= 1
                else:
                    items[i] = (key, start + take, length - take, bear)
                    demand[i] = length - take, 1, (length - take - 1) * bear
                    scaled[i] = demand[i] / self.scale
            total = sum(p[2] for p in pieces)
            if total == self.capacity:
                yield pieces
            else:
                yield from self.powers(pieces, total)
        self.waiting = [x for x, d in zip(items, demand[:, 0]) if d < np.inf]

    @staticmethod
    def powers(pieces: list[tuple[int, int, int]], total: int) -> Iterator[list[tuple[int, int, int]]]:
        """A sequence as sequences whose lengths are the powers of two that add up to it."""
        queue = [*pieces][::-1]
        while total:
            size = 1 << (total.bit_length() - 1)
            total -= size
            out = []
            while size:
                key, start, length = queue.pop()
                take = min(size, length)
                out.append((key, start, take))
                if take < length:
                    queue.append((key, start + take, length - take))
                size -= take
            yield out


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text", capacity: int = CAPACITY, segments: int = SEGMENTS, loss: int = LOSS, ids: bool = False, bears: Column | None = None, keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per piece (with ``ids`` also its token ids).

    ``bears`` tells which rows bear loss (null counts as no) and adds each piece's loss-bearing tokens as ``loss``; columns named in
    ``keep`` follow each piece.
    """
    ship(docs.sparkSession)
    mark = F.lit(True) if bears is None else F.coalesce(bears, F.lit(False))
    rows = docs.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), text_of(docs, text).alias("text"), mark.alias("bears"), *[F.col(f"`{c}`") for c in keep])
    extra = [f for f in rows.schema.fields[3:]]
    schema = T.StructType([*_parse(SCHEMA), *([T.StructField("loss", T.LongType())] if bears is not None else []), *([T.StructField("ids", T.ArrayType(T.LongType()))] if ids else []), *extra])
    with_loss = bears is not None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        v = vocabulary(path)
        arrow = to_arrow_schema(schema)
        packer = Packer(capacity, segments, loss)
        end = np.array([END_ID], "<u4").tobytes()
        held: dict[int, list] = {}  # ordinal -> [doc_id, ids not yet given out, place of the first, all tokens, bears loss, other columns]
        task, ordinal, sequence = TaskContext.get().partitionId() << 36, 0, 0
        out: list[tuple] = []

        def emit(pieces):
            nonlocal sequence
            at = 0
            for key, start, length in pieces:
                h = held[key]
                doc, own, begin, total, bear, more = h
                part = own[4 * (start - begin) : 4 * (start - begin + length)]
                out.append((doc, start, length, zlib.crc32(part), total, task + sequence, at, *(((length - 1) * bear,) if with_loss else ()), *((np.frombuffer(part, "<u4"),) if ids else ()), *more))
                at += length
                if start + length == total:
                    del held[key]
                else:  # pieces of an item are given out in order; what is gone isn't held
                    h[1], h[2] = own[4 * (start - begin + length) :], start + length
            sequence += 1

        def flush():
            cols = list(zip(*out)) if out else [[]] * len(arrow)
            batch = pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, arrow)], schema=arrow)
            out.clear()
            return batch

        gc.disable()  # hundreds of thousands of remembered words and no cycles: collecting only costs time
        for batch in batches:
            column = batch.column("text")
            names, marks, more = batch.column("doc_id").to_pylist(), batch.column("bears").to_pylist(), [c.to_pylist() for c in batch.columns[3:]]
            _, offsets = text_bytes(column)
            for i, j in slices(offsets):
                for k, one in zip(range(i, j), column.slice(i, j - i).to_pylist()):
                    own = v.encode(one) + end
                    n = len(own) // 4
                    held[ordinal] = [names[k], own, 0, n, marks[k], tuple(c[k] for c in more)]
                    for pieces in packer.add(ordinal, 0, n, marks[k]):
                        emit(pieces)
                    ordinal += 1
                if len(out) > 4000:
                    yield flush()
        gc.enable()
        for pieces in packer.drain():
            emit(pieces)
        yield flush()

    return rows.mapInArrow(run, schema)


def _parse(schema: str) -> list[T.StructField]:
    return [T.StructField(x.split(" ")[0], T.LongType()) for x in schema.split(", ")]


def pack_turns(conversations: DataFrame, path: str, loss: int = INSTRUCTION_LOSS, answering: str = "assistant", **limits) -> DataFrame:
    """Turns of conversations packed as instruction data: pieces with conv_id, turn, role and their loss-bearing tokens."""
    out = pack(conversations, path, "conv_id", "text", loss=loss, bears=F.col("role") == answering, keep=("turn", "role"), **limits)
    return out.withColumnRenamed("doc_id", "conv_id")
