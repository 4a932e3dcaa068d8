"""Exact n-gram Jaccard join by universe partition and pigeonhole (operator 6).

Sets of word shingles fall into size bands. A band fixes a number of segments, over which shingles are dealt by hash; if
two sets differ in at most H shingles, then for any allocation of units to segments that adds up to H + 1 there is a
segment in which they differ by less than its units. A set indexes every segment of its own band (in bands of small
sets also each segment less one shingle) and probes its own and the next lower bands with the cheapest allocation: one
unit (the segment itself) for the fullest segments first, two units (one deletion) where sets are small, and empty
segments last. Sets that meet in a signature are candidates; candidates are verified on their texts.

A band has a few segments, and each set probes a few, more than the pigeonhole asks for (its spare units). So a pair
meets in more than that many signatures, and a set whose costly signatures (those with many members) are no more
than its spare units gives them up without losing a link. What is left is filtered by sketches (parities of
counts of shingles by hash, whose distance never exceeds that of the sets), then verified on the texts.

Work per group of copies stays linear: equal sets are one class from the start; the members of a signature are first
tested against one or two of them; only pairs that are still in different components are then enumerated, in blocks.
So no link between different texts is lost, and no pair inside a component is made for nothing.

Defined results: null, empty and blank texts have an empty set, 0 shingles and themselves as component; one to four
words are one shingle; ids that are null take no part in the least id of a component (null if all are); repeated rows are
copies; an empty table gives no rows. Sets are named by 64-bit fingerprints.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cellbound.llm.common import _ODD, mix, salted_join, set_ids, shingle_sets, ship, slices, spare_names, text_bytes, text_of, written
from cellbound.llm.components import components

#: Similarity in hundredths; sets differ in at most (100 - S) / (100 + S) of their joint size.
SIMILARITY = 80
BAND_RATIO = 1.5
#: Bands whose sets have at most so many shingles also index one-deletion neighbourhoods.
SMALL = 32
#: Signature buckets per partition of the input; a bucket is what one task sorts at a time.
BUCKETS_PER_PARTITION = 4
BLOCK = 512
#: Rows that a group of block pairs holds, and the least and most buckets (as powers of two) of the filter of wanted texts.
ROWS_PER_SHARD, FILTER_BITS = 2000, (22, 26)
#: A signature with more members than this is costly.
COSTLY = 12


def least_sizes(largest: int = 1 << 31) -> np.ndarray:
    """The smallest set size of every band."""
    out = [1]
    while out[-1] < largest:
        out.append(max(out[-1] + 1, int(np.ceil(out[-1] * BAND_RATIO))))
    return np.array(out, np.int64)


LOWS = least_sizes()


def budget(a, b, similarity: int = SIMILARITY):
    """The most shingles in which two linked sets of these sizes differ."""
    return (a + b) * (100 - similarity) // (100 + similarity)


def segments_of(band: int, similarity: int = SIMILARITY) -> int:
    top = int(LOWS[band + 1]) - 1
    return int(budget(top, top * 100 // similarity, similarity)) + 1 + spare_units(band, similarity)


def spare_units(band: int, similarity: int = SIMILARITY) -> int:
    """Units beyond the pigeonhole's need; none where sets are small and deletions are used."""
    top = int(LOWS[band + 1]) - 1
    return 0 if top <= SMALL else 1 + int(budget(top, top * 100 // similarity, similarity)) // 16


def signatures(sets: np.ndarray, bounds: np.ndarray, similarity: int = SIMILARITY) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signature, row, flags): 1 for what a set indexes, 2 for what it probes, and 4 times the band."""
    size = np.diff(bounds)
    own = np.searchsorted(LOWS, size, "right") - 1
    out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for shift in range(0, 3):
        # sets that link with one of `shift` bands below
        rows = np.flatnonzero((size > 0) & (own - shift >= 0))
        if shift:
            rows = rows[(LOWS[own[rows] - shift + 1] - 1) * 100 >= size[rows] * similarity]
        for band in np.unique(own[rows] - shift):
            mine = rows[own[rows] - shift == band]
            sig, row, flag = _band_signatures(sets, bounds, mine, int(band), not shift, similarity)
            out.append((sig, row, flag.astype(np.uint8) | np.uint8(4 * band)))
    if not out:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.uint8)
    return tuple(np.concatenate(x) for x in zip(*out))


def _band_signatures(sets, bounds, rows, band: int, home: bool, similarity: int):
    m = segments_of(band, similarity)
    size = bounds[rows + 1] - bounds[rows]
    at = np.repeat(bounds[rows] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
    h = sets[at]
    local = np.repeat(np.arange(len(rows)), size)
    seg = local * m + ((h >> np.uint64(17)) % np.uint64(m)).astype(np.int64)
    value = mix(h ^ _ODD[3])
    lo = np.bincount(seg, (value & np.uint64(0xFFFFFFFF)).astype(np.float64), len(rows) * m).astype(np.uint64)
    hi = np.bincount(seg, (value >> np.uint64(32)).astype(np.float64), len(rows) * m).astype(np.uint64)
    content = lo + (hi << np.uint64(32))
    count = np.bincount(seg, minlength=len(rows) * m).reshape(len(rows), m)
    salt = mix(np.arange(m, dtype=np.uint64) + np.uint64(band) * np.uint64(1 << 32))
    name = lambda c, s: mix(c ^ salt[s])
    # what each row must probe: its budget against the largest partner of the band
    partner = np.minimum(int(LOWS[band + 1]) - 1, size)
    units = budget(size, partner, similarity) + 1 + spare_units(band, similarity)
    order = np.argsort(-count, axis=1, kind="stable")
    place = np.empty_like(order)
    np.put_along_axis(place, order, np.arange(m)[None, :].repeat(len(rows), 0), 1)
    full = (count > 0).sum(1)
    probe = (place < np.minimum(units, full)[:, None]) & (count > 0)
    short = np.maximum(units - full, 0)
    small = int(LOWS[band + 1]) - 1 <= SMALL
    double = np.zeros_like(probe)
    if small:
        # two units for the segments with the fewest shingles, whose deletions cost least
        rank = full[:, None] - 1 - place
        double = probe & (rank < np.minimum(short, full)[:, None])
        short = np.maximum(short - full, 0)
    probe |= (count == 0) & ((place - full[:, None]) < short[:, None])
    flat = np.arange(len(rows) * m)
    flags = (probe.ravel() * 2 + (1 if home else 0)).astype(np.int8)
    keep = flags > 0
    sig, row, flag = [name(content, flat % m)[keep]], [rows[flat // m][keep]], [flags[keep]]
    if small:
        less = name(content[seg] - value, seg % m)
        f = (double.ravel()[seg] * 2 + (1 if home else 0)).astype(np.int8)
        k = f > 0
        sig.append(less[k]), row.append(rows[local][k]), flag.append(f[k])
    return np.concatenate(sig), np.concatenate(row), np.concatenate(flag)


def sketch_of(own: np.ndarray) -> bytes:
    """Parities of the counts of a set's shingles in a power of two of buckets, one or two for each shingle, as bits."""
    width = 1 << int(np.clip(2 * len(own), 64, 1 << 16)).bit_length() - 1
    return np.packbits(np.bincount((own >> np.uint64(40)).astype(np.int64) & (width - 1), minlength=width) & 1, bitorder="little").tobytes()


def folded(sketch: bytes, width: int) -> np.ndarray:
    """The sketch for fewer buckets (``width`` in bytes)."""
    return np.bitwise_xor.reduce(np.frombuffer(sketch, np.uint8).reshape(-1, width), 0)


def sketch_distance(x: bytes, y: bytes) -> int:
    """At most the number of shingles in which the sets differ, as each of them changes one parity."""
    width = min(len(x), len(y))
    return int(np.bitwise_count(folded(x, width) ^ folded(y, width)).sum())


def fingerprints(documents: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_shingles, set_id, sketch) of every row; set_id is null for an empty set."""
    ship(documents.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column("text"))
            n, ids, sketch = [], [], []
            for i, j in slices(offsets):
                sets, bounds = shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                n.append(np.diff(bounds))
                ids.append(set_ids(sets, bounds))
                sketch += [sketch_of(sets[a:b]) for a, b in zip(bounds[:-1], bounds[1:])]
            n = np.concatenate(n) if n else np.zeros(0, np.int64)
            ids = np.concatenate(ids) if ids else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(ids, pa.int64(), mask=n == 0), pa.array(sketch, pa.binary())], ["doc_id", "n_shingles", "set_id", "sketch"])

    rows = documents.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), text_of(documents, text).alias("text"))
    return rows.mapInArrow(run, "doc_id long, n_shingles long, set_id long, sketch binary")


def signature_blobs(documents: DataFrame, buckets: int, text: str = "text") -> DataFrame:
    """(bucket, sigs): every task's signatures as packed arrays, a set that occurs again in the task only once."""
    ship(documents.sparkSession)

    def pack(sig, ids, n, flag):
        own = (mix(sig ^ _ODD[2]) % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(own, kind="stable")
        own, sig, ids, n, flag = own[order], sig[order], ids[order], n[order], flag[order]
        values, first = np.unique(own, return_index=True)
        ends = np.append(first[1:], len(own))
        return pa.RecordBatch.from_arrays(
            [pa.array(values, pa.int32()), *[pa.array([x[a:b].tobytes() for a, b in zip(first, ends)], pa.binary()) for x in (sig, ids, n.astype("<u4"), flag)]], ["bucket", "sig", "id", "n", "flag"]
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        held, amount = [], 0
        for batch in batches:
            data, offsets = text_bytes(batch.column("text"))
            for i, j in slices(offsets):
                sets, bounds = shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                ids = set_ids(sets, bounds)
                n = np.diff(bounds)
                new = np.zeros(len(n), bool)
                for k, x in enumerate(ids.tolist()):
                    if n[k] and x not in seen:
                        seen.add(x)
                        new[k] = True
                starts = bounds[:-1][new]
                own = np.concatenate([sets[a : a + k] for a, k in zip(starts, n[new])]) if new.any() else sets[:0]
                sig, row, flag = signatures(own, np.concatenate([[0], np.cumsum(n[new])]).astype(np.int64))
                held.append((sig, ids[new][row], n[new][row], flag))
                amount += len(sig)
                if amount > 700_000:
                    yield pack(*(np.concatenate(x) for x in zip(*held)))
                    held, amount = [], 0
        if amount:
            yield pack(*(np.concatenate(x) for x in zip(*held)))

    return documents.select(text_of(documents, text).alias("text")).mapInArrow(run, "bucket int, sig binary, id binary, n binary, flag binary")


def meetings(blobs: DataFrame) -> DataFrame:
    """(sig, id, n, flag, band, members, rep, rep_n, prev, prev_n): the sets of each signature that a probing and an indexing set share.

    ``rep`` is the least id of the signature, ``prev`` the next lower one; ``members`` counts the sets that share it.
    """

    def meet(table: pa.Table) -> pa.Table:
        sig, ids, n, flag = (np.frombuffer(b"".join(table.column(c).to_pylist()), t) for c, t in (("sig", np.uint64), ("id", np.int64), ("n", "<u4"), ("flag", np.uint8)))
        order = np.argsort(sig, kind="stable")
        s = sig[order]
        near = np.zeros(len(s), bool)
        near[1:] = s[1:] == s[:-1]
        near[:-1] |= near[1:].copy()
        order = order[near]  # signatures that stand alone are most
        order = order[np.lexsort((ids[order], sig[order]))]
        s, i, k, f = sig[order], ids[order], n[order].astype(np.int64), flag[order]
        # a set once in a signature, with all its flags
        first = np.ones(len(s), bool)
        first[1:] = (s[1:] != s[:-1]) | (i[1:] != i[:-1])
        at = np.flatnonzero(first)
        f = np.bitwise_or.reduceat(f, at) if len(at) else f
        s, i, k = s[at], i[at], k[at]
        start = np.ones(len(s), bool)
        start[1:] = s[1:] != s[:-1]
        heads = np.flatnonzero(start)
        run = np.cumsum(start) - 1
        length = np.diff(np.append(heads, len(s)))
        both = np.bitwise_or.reduceat(f, heads) & 3 if len(heads) else f
        ok = ((length > 1) & (both == 3))[run] if len(heads) else np.zeros(0, bool)
        rep = heads[run] if len(heads) else run
        prev = np.maximum(np.arange(len(s)) - 1, rep)
        members = length[run] if len(heads) else run
        cols = [s.view(np.int64)[ok], i[ok], k[ok], (f[ok] & 3).astype(np.int32), (f[ok] >> 2).astype(np.int32), members[ok].astype(np.int32), i[rep][ok], k[rep][ok], i[prev][ok], k[prev][ok]]
        return pa.Table.from_arrays([pa.array(c) for c in cols], names=["sig", "id", "n", "flag", "band", "members", "rep", "rep_n", "prev", "prev_n"])

    return blobs.groupBy("bucket").applyInArrow(meet, "sig long, id long, n long, flag int, band int, members int, rep long, rep_n long, prev long, prev_n long")


def allocated(met: DataFrame) -> DataFrame:
    """``met`` less the costly signatures of sets that have spare units for all of them."""
    spare = F.element_at(F.array(*[F.lit(spare_units(b)) for b in range(len(LOWS) - 1)]), F.col("band") + 1)
    cheap = met.where(F.col("members") <= COSTLY)
    costly = met.where(F.col("members") > COSTLY).select("sig", "id", "n", "flag", "band")
    needed = costly.groupBy("id", "band").agg(F.count("*").alias("has")).where(F.col("has") > spare).select("id", "band")
    left = costly.join(needed, ["id", "band"])
    ends = left.groupBy("sig").agg(F.count("*").alias("m"), F.min(F.struct("id", "n")).alias("least"), F.max(F.struct("id", "n")).alias("most")).where(F.col("m") > 1)
    left = salted_join(left, ends, "sig", "id").select("sig", "id", "n", "flag", "band", F.col("m").cast("int").alias("members"), F.col("least.id").alias("rep"), F.col("least.n").alias("rep_n"), F.col("most.id").alias("prev"), F.col("most.n").alias("prev_n"))
    return cheap.unionByName(left)


def sizes_fit(n1: str, n2: str, similarity: int = SIMILARITY):
    return F.least(n1, n2) * 100 >= F.greatest(n1, n2) * similarity


def wanted_texts(documents: DataFrame, ids: DataFrame, text: str = "text") -> DataFrame:
    """(set_id, text): one text of each wanted set.

    A bit filter of bounded size keeps most other texts out of the shuffle; what it lets through is joined exactly.
    """
    spark = documents.sparkSession
    ship(spark)
    width = int(np.clip((16 * ids.count()).bit_length(), *FILTER_BITS))
    spot = F.pmod(F.xxhash64("set_id"), F.lit(1 << width))
    words = ids.select(F.col("id").alias("set_id")).select(spot.alias("spot")).groupBy(F.shiftright("spot", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(pmod(spot, 64) as int))")).alias("bits")).toPandas()
    bits = np.zeros(1 << (width - 6), np.int64)
    bits[words["word"].to_numpy(np.int64)] = words["bits"].to_numpy(np.int64)
    shared = spark.sparkContext.broadcast(bits)  # at most eight megabytes, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        table = np.unpackbits(shared.value.view(np.uint8), bitorder="little")
        for batch in batches:
            data, offsets = text_bytes(batch.column("text"))
            for i, j in slices(offsets):
                sets, bounds = shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                names = set_ids(sets, bounds)
                keep = []
                for k in np.flatnonzero((np.diff(bounds) > 0) & (table[filter_spots(names, width)] > 0)).tolist():
                    if names[k] not in seen:
                        seen.add(int(names[k]))
                        keep.append(k)
                yield pa.RecordBatch.from_arrays([pa.array(names[keep], pa.int64()), batch.column("text").slice(i, j - i).take(pa.array(keep, pa.int64())).cast(pa.string())], ["set_id", "text"])

    rows = documents.select(text_of(documents, text).alias("text")).mapInArrow(run, "set_id long, text string")
    return rows.join(ids.select(F.col("id").alias("set_id")), "set_id", "left_semi").groupBy("set_id").agg(F.min("text").alias("text"))


def filter_spots(ids: np.ndarray, width: int) -> np.ndarray:
    """xxhash64 of a long with Spark's seed, modulo the filter's size."""
    p1, p2, p3, p4, p5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    rot = lambda x, r: (x << np.uint64(r)) | (x >> np.uint64(64 - r))
    h = np.uint64(42) + p5 + np.uint64(8) + np.zeros(len(ids), np.uint64)
    h ^= rot(ids.view(np.uint64) * p2, 31) * p1
    h = rot(h, 27) * p1 + p4
    h = (h ^ (h >> np.uint64(33))) * p2
    h = (h ^ (h >> np.uint64(29))) * p3
    h ^= h >> np.uint64(32)
    return (h & np.uint64((1 << width) - 1)).astype(np.int64)


def plausible(pairs: DataFrame, prints: DataFrame, similarity: int = SIMILARITY) -> DataFrame:
    """The (a, b) of ``pairs`` that sketches don't rule out."""
    own = prints.where(F.col("set_id").isNotNull()).groupBy("set_id").agg(F.first("sketch").alias("sketch"), F.first("n_shingles").alias("n"))
    left, right = (own.select(F.col("set_id").alias(k), F.col("sketch").alias(f"sketch_{k}"), F.col("n").alias(f"n_{k}")) for k in "ab")
    rows = pairs.join(left, "a").join(right, "b").select("a", "b", "n_a", "n_b", "sketch_a", "sketch_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.column("n_a").to_numpy() + batch.column("n_b").to_numpy()
            x, y = batch.column("sketch_a").to_pylist(), batch.column("sketch_b").to_pylist()
            keep = pa.array([sketch_distance(p, q) <= e for p, q, e in zip(x, y, budget(n, 0, similarity).tolist())], pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], ["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, similarity: int = SIMILARITY) -> DataFrame:
    """The (a, b) of ``pairs`` whose sets reach the similarity, by exact intersection."""
    left = texts.select(F.col("set_id").alias("a"), F.col("text").alias("text_a"))
    right = texts.select(F.col("set_id").alias("b"), F.col("text").alias("text_b"))
    rows = pairs.join(left, "a").join(right, "b").select("a", "b", "text_a", "text_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[int, np.ndarray] = {}
        size = 0

        def set_of(name: int, text: str) -> np.ndarray:
            nonlocal size
            if name not in known:
                if size > 2_000_000:
                    known.clear()
                    size = 0
                raw = np.frombuffer(text.encode(), np.uint8)
                known[name] = shingle_sets(raw, np.array([0, len(raw)]))[0]
                size += len(known[name])
            return known[name]

        for batch in batches:
            a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
            ok = []
            for k in range(batch.num_rows):
                x = set_of(a[k], batch.column("text_a")[k].as_py())
                y = set_of(b[k], batch.column("text_b")[k].as_py())
                common = len(x) + len(y) - len(np.union1d(x, y))
                ok.append(100 * common >= similarity * (len(x) + len(y) - common))
            keep = pa.array(ok, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], ["a", "b"])

    return rows.mapInArrow(run, "a long, b long")


#: Pairs that a task compares at a time.
TOGETHER = 200_000


def near_pairs(group: np.ndarray, n, flag, comp, own, same, sketches: list[bytes], nearest: bool, similarity: int = SIMILARITY) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row numbers of pairs within groups (rows in order of ``group``) that may link and lie in different components.

    With ``nearest`` only each row's closest by sketch. ``same`` tells for a row whether its group is one block.
    """
    start = np.flatnonzero(np.append(True, group[1:] != group[:-1])) if len(group) else np.zeros(0, np.int64)
    size = np.diff(np.append(start, len(group)))
    after = np.repeat(start + size, size) - np.arange(len(group)) - 1  # rows that follow in the group
    work = np.cumsum(np.add.reduceat(after, start)) if len(start) else start
    widths = np.array([len(x) for x in sketches], np.int64)
    lo = 0
    while lo < len(start):
        hi = max(lo + 1, int(np.searchsorted(work, (work[lo - 1] if lo else 0) + TOGETHER, "right")))
        a, z = start[lo], start[hi] if hi < len(start) else len(group)
        lo = hi
        many = after[a:z]
        i = np.repeat(np.arange(a, z), many)
        j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(many) - many, many)
        ok = (comp[i] != comp[j]) & (np.minimum(n[i], n[j]) * 100 >= np.maximum(n[i], n[j]) * similarity) & ((flag[i] | flag[j]) == 3) & (same[i] | (own[i] != own[j]))
        i, j = i[ok], j[ok]
        far = np.full(len(i), 1 << 40)
        for w in np.unique(np.minimum(widths[i], widths[j])):
            at = np.flatnonzero(np.minimum(widths[i], widths[j]) == w)
            rows, back = np.unique(np.concatenate([i[at], j[at]]), return_inverse=True)
            table = np.stack([folded(sketches[r], w) for r in rows])
            step = max(1, (8 << 20) // int(w))
            for c in range(0, len(at), step):
                x, y = table[back[c : min(c + step, len(at))]], table[back[len(at) + c : len(at) + c + step]]
                far[at[c : c + step]] = np.bitwise_count(x ^ y).sum(1, dtype=np.int64)
        ok = far <= budget(n[i], n[j], similarity)
        i, j, far = i[ok], j[ok], far[ok]
        if nearest and len(i):
            row, other, d = np.concatenate([i, j]), np.concatenate([j, i]), np.tile(far, 2)
            order = np.lexsort((other, d, row))
            first = order[np.append(True, row[order][1:] != row[order][:-1])]
            i, j = row[first], other[first]
        yield i, j


def cross_pairs(open_rows: DataFrame, nearest: bool) -> DataFrame:
    """(a, b): plausible pairs of each signature that lie in different components, one side probing what the other indexes.

    Rows (sig, id, n, flag, comp, members, sketch). Members of a signature are cut into blocks, and each pair of
    blocks is a group.
    """
    ship(open_rows.sparkSession)
    blocks = (F.floor((F.col("members") - 1) / BLOCK) + 1).cast("int")
    rows = open_rows.agg(F.coalesce(F.sum(blocks), F.lit(0))).first()[0]  # as often as each is repeated below
    dealt = open_rows.withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    spread = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(
        "sig", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "id", "n", "flag", "comp", "sketch"
    )
    shards = F.pmod(F.xxhash64("sig", "x", "y"), F.lit(max(4096, rows // ROWS_PER_SHARD))).cast("int")

    def pairs(table: pa.Table) -> pa.Table:
        sig, x, y, own, ids, n, flag, comp = (table.column(c).to_numpy() for c in ("sig", "x", "y", "own", "id", "n", "flag", "comp"))
        order = np.lexsort((ids, y, x, sig))
        new = np.append(True, (sig[order][1:] != sig[order][:-1]) | (x[order][1:] != x[order][:-1]) | (y[order][1:] != y[order][:-1]))
        sketches = table.column("sketch").to_pylist()
        own, ids, n, flag, comp, same = (v[order] for v in (own, ids, n, flag, comp, x == y))
        got = [np.stack([np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j])], 1) for i, j in near_pairs(np.cumsum(new), n, flag, comp, own, same, [sketches[k] for k in order], nearest)]
        both = np.unique(np.concatenate(got), axis=0) if got else np.zeros((0, 2), np.int64)
        return pa.Table.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], names=["a", "b"])

    return spread.withColumn("shard", shards).groupBy("shard").applyInArrow(pairs, "a long, b long").distinct()


def linked_components(documents: DataFrame, prints: DataFrame, text: str = "text") -> DataFrame:
    """(id, root): the component of every set that links with another one."""
    partitions = documents.rdd.getNumPartitions()
    met = written(meetings(signature_blobs(documents, max(8, partitions * BUCKETS_PER_PARTITION), text)), "meetings")
    met = written(allocated(met), "allocated")
    order = lambda x, y: (F.least(x, y).alias("a"), F.greatest(x, y).alias("b"))
    star = met.where((F.col("id") != F.col("rep")) & sizes_fit("n", "rep_n")).select(*order("id", "rep"))
    chain = met.where((F.col("id") != F.col("prev")) & sizes_fit("n", "prev_n")).select(*order("id", "prev"))
    tested = written(star.unionByName(chain).distinct(), "pairs")
    edges = _verify(tested, prints, documents, text)
    sketches = prints.where(F.col("set_id").isNotNull()).groupBy(F.col("set_id").alias("id")).agg(F.first("sketch").alias("sketch"))
    # two rounds with each set's nearest of another component, which join nearly all; then all pairs that are still open
    for nearest in (1, 2, 0):
        roots = written(components(edges), "components")
        # of two or three members all pairs are tested already
        wide = met.where(F.col("members") > 3).select("sig", "id", "n", "flag", "members")
        if nearest:  # sets that are close meet in many signatures, so an eighth of them will do for this round
            wide = wide.where(F.pmod(F.xxhash64("sig"), F.lit(8)) == nearest)
        named = wide.join(roots, "id", "left").select("sig", "id", "n", "flag", "members", F.coalesce("root", "id").alias("comp"))
        split = named.groupBy("sig").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).where(F.col("low") != F.col("high")).select("sig")
        open_rows = written(salted_join(named, split, "sig", "id").join(sketches, "id"), "open")
        rest = cross_pairs(open_rows, nearest > 0).join(tested, ["a", "b"], "left_anti")
        rest = written(rest, "pairs")
        if rest.isEmpty():
            if nearest:
                continue
            return roots
        edges = written(edges.unionByName(_verify(rest, None, documents, text)), "links")
        tested = tested.unionByName(rest)
    return components(edges)


def _verify(pairs: DataFrame, prints: DataFrame | None, documents: DataFrame, text: str) -> DataFrame:
    likely = pairs if prints is None else written(plausible(pairs, prints), "likely")
    ids = likely.select(F.col("a").alias("id")).unionByName(likely.select(F.col("b").alias("id"))).distinct()
    return written(verified(likely, written(wanted_texts(documents, ids, text), "texts")), "links", 200)


def component_table(documents: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """doc_id, n_shingles and component_id of every row."""
    prints = written(fingerprints(documents, doc_id, text), "fingerprints")
    roots = linked_components(documents, prints, text)
    classes = prints.where(F.col("set_id").isNotNull()).groupBy("set_id").agg(F.min("doc_id").alias("least"))
    named = classes.join(roots.select(F.col("id").alias("set_id"), "root"), "set_id", "left").withColumn("root", F.coalesce("root", "set_id"))
    groups = named.groupBy("root").agg(F.min("least").alias("component_id"))
    named = named.join(groups, "root").select("set_id", "component_id")
    prints = prints.drop("sketch")
    some = prints.where(F.col("set_id").isNotNull()).join(named, "set_id").select("doc_id", "n_shingles", "component_id")
    none = prints.where(F.col("set_id").isNull()).select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))  # empty sets meet in no join
    return some.unionByName(none)


def keep_one(documents: DataFrame) -> DataFrame:
    """Pipeline stage: one row of every group of linked documents stays, one with the least id (of several texts with that id, one).

    Rows with an empty set link with nothing, so all of them stay. Ids that are null come last, and an id may repeat: rows
    are told apart by their sets, so unlinked texts of one id both stay, and of a group without ids one row does.
    """
    set_id, least = spare_names(documents, "set", "least")
    prints = written(fingerprints(documents), "fingerprints")
    roots = linked_components(documents, prints, "text")
    sets = prints.where(F.col("set_id").isNotNull()).groupBy("set_id").agg(F.min("doc_id").alias("least"))
    sets = written(sets.join(roots.select(F.col("id").alias("set_id"), "root"), "set_id", "left").withColumn("root", F.coalesce("root", "set_id")), "sets")
    first = sets.groupBy("root").agg(F.min(F.struct(F.col("least").isNull(), "least", "set_id")).alias("s")).select("root", "s.least", "s.set_id")
    # ids that name one row decide by themselves
    plain = prints.groupBy("doc_id").agg(F.count("*").alias("rows"))
    odd = not plain.where((F.col("rows") > 1) | F.col("doc_id").isNull()).isEmpty()
    names = [f"`{c}`" for c in documents.columns]
    if not odd:
        keep = first.select(F.col("least").alias("doc_id")).unionByName(prints.where(F.col("set_id").isNull()).select("doc_id"))
        return documents.join(keep, "doc_id", "left_semi").select(*names)
    marked = written(with_sets(documents, set_id), "marked")
    full = marked.where(F.col(set_id).isNotNull())
    own = first.select(F.col("set_id").alias(set_id), F.col("least").alias(least))
    kept = full.join(own, set_id).where(F.col("doc_id").cast("long").eqNullSafe(F.col(least))).dropDuplicates([set_id])
    return kept.select(*names).unionByName(marked.where(F.col(set_id).isNull()).select(*names))


def with_sets(documents: DataFrame, name: str, text: str = "text") -> DataFrame:
    """``documents`` with the name of each row's set (null for an empty one)."""
    ship(documents.sparkSession)
    at = documents.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column(at).cast(pa.large_string()))
            ids, empty = [], []
            for i, j in slices(offsets):
                sets, bounds = shingle_sets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                ids.append(set_ids(sets, bounds))
                empty.append(np.diff(bounds) == 0)
            ids = pa.array(np.concatenate(ids), pa.int64(), mask=np.concatenate(empty)) if ids else pa.array([], pa.int64())
            yield pa.RecordBatch.from_arrays([*batch.columns, ids], [*batch.schema.names, name])

    return documents.mapInArrow(run, T.StructType([*documents.schema.fields, T.StructField(name, T.LongType())]))
