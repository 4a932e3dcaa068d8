"""Ground shared by the operators on training text.

* Arrow text columns seen as one byte array plus offsets, cut into slices of bounded size.
* A vectorised word splitter that hashes words without making Python strings.
* Tables written to, and read back from, the folder that driver and executors share.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

SLICE_BYTES = 1 << 18
"""Text that one vectorised step holds at a time; a longer text is a slice of its own."""

_OWN: dict[str, str] = {}


# ---------------------------------------------------------------- shared tables
def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; in a local session that names none, one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not (spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local[")):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="cellbound-")
    return _OWN[app]


BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: Rows of an Arrow batch, so that long texts don't fill the memory of workers.
ROWS = 1000


def written(df: DataFrame, name: str, batch: int = ROWS) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: lineage ends there, and any executor can read it again.

    While it is written, Arrow batches hold at most ``batch`` rows.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(BATCH)
    spark.conf.set(BATCH, str(min(batch, int(before)) if int(before) > 0 else batch))
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(BATCH, before)
    return spark.read.schema(df.schema).parquet(path)


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package from where the driver has it, when it isn't installed.

    Results are read after an operator has returned, so the session's Arrow batches are held to ``ROWS`` rows from here on,
    unless it asks for fewer.
    """
    import os

    if not 0 < int(spark.conf.get(BATCH)) <= ROWS:
        spark.conf.set(BATCH, str(ROWS))

    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)


# ---------------------------------------------------------------- columns
def without(df: DataFrame, *names: str) -> DataFrame:
    """``df`` less the columns whose names an operator is about to write (in any case of letters)."""
    gone = {n.lower() for n in names}
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c.lower() not in gone])


def spare_names(df: DataFrame, *names: str) -> list[str]:
    """Names for helper columns that no column of ``df`` has, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        name = f"cb_{name}"
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def salted_join(large: DataFrame, small: DataFrame, key: str, spread: str, salts: int = 8) -> DataFrame:
    """Inner join in which the rows of a hot key are dealt to ``salts`` tasks by ``spread``; ``small`` is repeated as often."""
    (salt,) = spare_names(large.join(small.limit(0), key, "left"), "salt")
    own = large.withColumn(salt, F.pmod(F.xxhash64(F.lit("salt"), spread), F.lit(salts)).cast("int"))
    return own.join(small.withColumn(salt, F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), [key, salt]).drop(salt)


def text_of(df: DataFrame, text: str = "text") -> F.Column:
    return F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))


def crc_fold(column: F.Column, modulus: int) -> F.Column:
    """crc32 of the id as text, modulo ``modulus``; a null id falls in no fold and gives -1."""
    return F.coalesce(F.crc32(column.cast("string").cast("binary")) % modulus, F.lit(-1))


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[dict]], schema: T.StructType) -> DataFrame:
    """mapInArrow with ``fn`` giving dicts of columns per batch, cast to ``schema``."""
    ship(df.sparkSession)
    target = T.StructType(schema.fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        arrow = to_arrow_schema(target)
        for batch in batches:
            for columns in fn(batch):
                yield pa.RecordBatch.from_arrays([as_arrow(columns[f.name], f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(run, target)


def as_arrow(values, kind: pa.DataType) -> pa.Array:
    if isinstance(values, pa.ChunkedArray):
        values = values.combine_chunks()
    if isinstance(values, pa.Array):
        return values if values.type == kind else values.cast(kind)
    return pa.array(values, type=kind)


# ---------------------------------------------------------------- bytes and words
def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column, and n + 1 offsets; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    values = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return values[at[0] : at[-1]], at - at[0]


def slices(offsets: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of rows of at most ``most`` bytes, or of one row."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def lower_table() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


def class_table(chars: bytes) -> np.ndarray:
    table = np.zeros(256, bool)
    table[np.frombuffer(chars, np.uint8)] = True
    return table


LOWER = lower_table()
BLANK = class_table(b" \t\n\x0b\x0c\r")
#: Letters of ASCII, and every byte of longer UTF-8 characters.
LETTER = class_table(bytes(range(65, 91)) + bytes(range(97, 123)) + bytes(range(128, 256)))

_BASE = np.uint64(0x9E3779B97F4A7C15)
_UNBASE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_BYTE = np.random.default_rng(20240117).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (multiply and shift)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = max(SLICE_BYTES + 1, n + 1)
    if size not in _POWERS:
        if size > SLICE_BYTES + 1:  # for one very long text; not kept
            return _ramp(_BASE, size), _ramp(_UNBASE, size)
        _POWERS[size] = _ramp(_BASE, size), _ramp(_UNBASE, size)
    return _POWERS[size]


def _ramp(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


class Words(NamedTuple):
    hash: np.ndarray
    doc: np.ndarray
    start: np.ndarray
    end: np.ndarray
    #: For each asked number of bytes: (word numbers, hashes of the beginnings) of the words that are longer.
    beginnings: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def split_words(data: np.ndarray, offsets: np.ndarray, inside: np.ndarray, fold: np.ndarray = LOWER, beginnings: tuple[int, ...] = ()) -> Words:
    """Runs of bytes for which ``inside`` holds, never across texts, with 64-bit hashes of their folded bytes."""
    n = len(data)
    if not n:
        e = np.zeros(0, np.int64)
        return Words(e.astype(np.uint64), e, e, e, {k: (e, e.astype(np.uint64)) for k in beginnings})
    low = fold[data]
    word = inside[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.zeros(n, bool)
    before[1:] = word[:-1]
    before &= ~edge[:n]
    after = np.zeros(n, bool)
    after[:-1] = word[1:]
    after &= ~edge[1:]
    start, end = np.flatnonzero(word & ~before), np.flatnonzero(word & ~after) + 1
    power, unpower = _powers(n)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(_BYTE[low] * power[:n], out=total[1:])
    h = (total[end] - total[start]) * unpower[start]
    h = mix(h ^ ((end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)))
    begun = {}
    for k in beginnings:
        longer = np.flatnonzero(end - start > k)
        a = start[longer]
        begun[k] = longer, mix(((total[a + k] - total[a]) * unpower[a]) ^ np.uint64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
    return Words(h, np.searchsorted(offsets, start, "right") - 1, start, end, begun)


def hash_of(word: str) -> int:
    """The hash that split_words gives this word when all of it is inside."""
    raw = np.frombuffer(word.encode(), np.uint8)
    return int(split_words(raw, np.array([0, len(raw)]), np.ones(256, bool)).hash[0])


# ---------------------------------------------------------------- shingles
SHINGLE = 5
_ODD = np.random.default_rng(7).integers(1, 1 << 63, 8, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct 5-word shingles of each text as ascending 64-bit hashes, all in one array, and n + 1 bounds.

    Words are runs of non-blank bytes, A-Z lower-cased; a text of one to four words has its whole sequence as one
    shingle, a text without words none.
    """
    n = len(offsets) - 1
    w = split_words(data, offsets, ~BLANK)
    count = np.bincount(w.doc, minlength=n)
    first = np.zeros(n + 1, np.int64)
    np.cumsum(count, out=first[1:])
    h, total = w.hash, len(w.hash)
    sets: list[np.ndarray] = []
    if total >= SHINGLE:
        s = h[: total - 4] * _ODD[0]
        for k in range(1, SHINGLE):
            s = s + h[k : total - 4 + k] * _ODD[k]
        s = mix(s)
    for i in range(n):
        a, k = first[i], count[i]
        if k >= SHINGLE:
            own = np.sort(s[a : a + k - 4])
            new = np.ones(len(own), bool)
            np.not_equal(own[1:], own[:-1], out=new[1:])
            sets.append(own[new])
        elif k:
            sets.append(mix((h[a : a + k] * _ODD[:k]).sum(keepdims=True) + _ODD[7:8] * np.uint64(k)))
        else:
            sets.append(np.zeros(0, np.uint64))
    bounds = np.zeros(n + 1, np.int64)
    np.cumsum([len(x) for x in sets], out=bounds[1:])
    return (np.concatenate(sets) if sets else np.zeros(0, np.uint64)), bounds


def sum_by(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sums (modulo 2^64) of consecutive ranges; an empty range gives 0."""
    total = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


def set_ids(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A 64-bit name of each set (as int64) made from two commutative sums over its members and its size."""
    one = sum_by(mix(values ^ _ODD[5]), bounds)
    two = sum_by(mix(values + _ODD[6]), bounds)
    size = np.diff(bounds).astype(np.uint64)
    return mix(one ^ mix(two + size * _ODD[7])).view(np.int64)
