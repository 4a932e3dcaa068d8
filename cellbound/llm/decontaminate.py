"""Benchmark decontamination by q-gram lemma filtering and banded alignment (operator 7).

Texts and items are folded alike: ASCII and Latin-1 letters lower-cased, every run of blanks one space. An item of n bytes may differ
from its occurrence by an edit budget of e = ``share`` * n edits, rounded down, whatever its length. One edit destroys at
most q q-grams, so an occurrence shares at least (n - q + 1) - q * e positional q-grams with the item, all on diagonals at
most e from that of its start. An item's q is at most ``Q`` and small enough for that bound to be positive: n / (e + 1), so a
short item is sought by shorter q-grams, or whole if it allows no edit. Shared q-grams are counted in diagonal bands twice
as wide as that range, overlapping by half, so some band holds them all; bands that reach the bound are candidate regions.
A region that holds the item as it is needs no more; any other is verified by an alignment of the whole item inside the
region in a band of diagonals, which gives the least edit distance.

The items are a small table by nature; their q-gram indexes are made in each task from a broadcast list after a check of its
size (``MOST_ITEM_BYTES``), and an item table beyond that is worked off in parts of that size. Work is per text, so copies
and hot passages need no grouping. Memory is bounded: q-grams that texts and items share are paired ``ENTRIES`` at a time, by
documents, then by items; an item that meets one document more often than that is aligned with all of it, in windows.

Defined results: null or blank texts and items match nothing; ids that are null stay null in the result; equal items each
match; a repeated document row gives its rows again; empty tables give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellbound.llm.common import BLANK, LOWER, ship, slices, text_bytes, text_of

Q = 8
EDIT_SHARE = 0.10
MOST_ITEM_BYTES = 8 << 20
#: Shared q-grams that are held at a time, bytes of alignments side by side, and bands that become one region at most.
ENTRIES, CELLS, RUN = 1 << 19, 1 << 19, 4


def folded(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Folded bytes, offsets, and where each kept byte was; leading blanks of a text go, trailing ones leave one."""
    blank = BLANK[data]
    before = np.ones(len(data), bool)
    before[1:] = blank[:-1]
    starts = offsets[:-1]
    before[starts[starts < len(data)]] = True
    keep = ~(blank & before)
    low = LOWER[data]
    low[blank] = 32
    # upper-case Latin-1 letters in UTF-8
    high = np.flatnonzero((low[:-1] == 0xC3) & (low[1:] >= 0x80) & (low[1:] <= 0x9E) & (low[1:] != 0x97)) + 1 if len(low) else np.zeros(0, np.int64)
    low[high] += 0x20
    at = np.flatnonzero(keep)
    total = np.zeros(len(data) + 1, np.int64)
    np.cumsum(keep, out=total[1:])
    return low[at], total[offsets], at


def grams(b: np.ndarray, q: int = Q) -> np.ndarray:
    """Every q-byte window (q <= 8) as one number."""
    n = len(b) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    padded = np.concatenate([b, np.zeros(8, np.uint8)])
    g = np.ndarray((n,), "<u8", padded, strides=(1,)).copy()  # overlapping reads
    return g if q == 8 else g & np.uint64((1 << 8 * q) - 1)


class Grams:
    """The q-grams of some items: ascending grams, and of each the (item, place) entries in order of items."""

    def __init__(self, q: int, items: list[int], texts: list[np.ndarray], amount: int):
        self.q, self.amount = q, amount
        g = [grams(texts[i], q) for i in items]
        gram, item, place = (np.concatenate(x) for x in (g, [np.full(len(x), i, np.int64) for i, x in zip(items, g)], [np.arange(len(x)) for x in g]))
        order = np.argsort(gram, kind="stable")
        self.gram, first = np.unique(gram[order], return_index=True)
        self.item, self.place = item[order], place[order]
        self.entry = np.repeat(np.arange(len(self.gram)), np.diff(np.append(first, len(gram)))) * amount + self.item
        self.shift = np.uint64(64 - int(np.clip(int(len(gram) * 8).bit_length(), 12, 22)))
        self.bits = np.zeros(1 << (64 - int(self.shift)), bool)
        self.bits[self._spot(self.gram)] = True

    def _spot(self, g: np.ndarray) -> np.ndarray:
        return ((g * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def hits(self, b: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(doc, place in it, number of the gram) of the indexed grams in ``b``, folded texts one after another."""
        g = grams(b, self.q)
        at = np.flatnonzero(self.bits[self._spot(g)])
        k = np.minimum(np.searchsorted(self.gram, g[at]), len(self.gram) - 1)
        hit = self.gram[k] == g[at]
        at, k = at[hit], k[hit]
        doc = np.searchsorted(offsets, at, "right") - 1
        inside = at + self.q <= offsets[doc + 1]
        return doc[inside], (at - offsets[doc])[inside], k[inside]

    def tiles(self, doc: np.ndarray, at: np.ndarray, k: np.ndarray, low: int = 0, high: int | None = None, most: int | None = None) -> Iterator[tuple]:
        """(doc, at, first, last, item): hits with the entries that they meet, at most ``ENTRIES`` pairs at a time.

        Documents are taken apart first, then items; a single item that meets a document more often than that comes with its number
        and without pairs.
        """
        high = self.amount if high is None else high
        most = ENTRIES if most is None else most
        first, last = np.searchsorted(self.entry, k * self.amount + low), np.searchsorted(self.entry, k * self.amount + high)
        total = np.cumsum(last - first)
        if not len(total) or not total[-1]:
            return
        if total[-1] <= most:
            yield doc, at, first, last, None
        elif doc[0] != doc[-1]:
            cut = int(np.searchsorted(doc, doc[min(int(np.searchsorted(total, total[-1] // 2)), len(doc) - 1)], "left"))
            cut = cut or int(np.searchsorted(doc, doc[0], "right"))
            for part in (slice(0, cut), slice(cut, None)):
                yield from self.tiles(doc[part], at[part], k[part], low, high, most)
        elif high - low > 1:
            middle = (low + high) // 2
            yield from self.tiles(doc, at, k, low, middle, most)
            yield from self.tiles(doc, at, k, middle, high, most)
        else:
            yield doc[:1], at[:1], first[:1], last[:1], low


class Items:
    """Items with the edits that each may have, and their q-gram indexes; equal items are one."""

    def __init__(self, ids: list, texts: list[str], q: int = Q, share: float = EDIT_SHARE):
        if not 0 <= share < 1 or not 0 < q <= 8:
            raise ValueError("a share of edits below one, and q-grams of one to eight bytes")
        names: dict[bytes, list] = {}
        for name, text in zip(ids, texts):
            raw = np.frombuffer((text or "").encode(), np.uint8)
            b = folded(raw, np.array([0, len(raw)]))[0].tobytes().rstrip(b" ")
            if b:
                names.setdefault(b, []).append(name)
        self.text, self.names = list(names), list(names.values())
        self.bytes = [np.frombuffer(b, np.uint8) for b in self.text]
        self.size = np.array([len(b) for b in self.text], np.int64)
        self.edits = np.floor(self.size * share + 1e-9).astype(np.int64)
        self.q = np.minimum(q, self.size // (self.edits + 1)).clip(1)
        self.bound = np.maximum(self.size - self.q + 1 - self.q * self.edits, 1)
        self.grams = [Grams(int(x), np.flatnonzero(self.q == x).tolist(), self.bytes, len(self.text)) for x in np.unique(self.q)]

    def regions(self, b: np.ndarray, offsets: np.ndarray) -> Iterator[np.ndarray]:
        """(doc, item, least start, most start) of candidate regions; bands that overlap are one, up to a few."""
        length = np.diff(offsets)
        for index in self.grams:
            for doc, at, first, last, alone in index.tiles(*index.hits(b, offsets)):
                if alone is None:
                    yield self._merged(self._bands(index, doc, at, first, last), length)
                else:  # an item that meets everything: all starts, in windows
                    step = max(4 * (2 * int(self.edits[alone]) + 1), 4096)
                    low = np.arange(0, max(int(length[doc[0]]), 1), step)
                    yield np.stack([np.full(len(low), doc[0]), np.full(len(low), alone), low, np.minimum(low + step, length[doc[0]])], 1)

    def _bands(self, index: Grams, doc, at, first, last) -> np.ndarray:
        """(doc, item, band) of the bands of diagonals that reach the bound, in order."""
        times = last - first
        entry = np.repeat(first - (np.cumsum(times) - times), times) + np.arange(times.sum())
        item, place = index.item[entry], index.place[entry]
        doc, diagonal = np.repeat(doc, times), np.repeat(at, times) - place
        # diagonals from -size on; band k covers [k * w, (k + 2) * w), so a range of w + 1 lies in one of them
        band = (diagonal + self.size[item]) // (2 * self.edits[item] + 1)
        pair = doc * len(self.text) + item
        some, pair = np.unique(pair, return_inverse=True) if len(pair) and pair[-1] >> 30 else (None, pair)
        code = (pair << 32) + band + 1
        code = np.concatenate([code, code - 1])
        values, group, n = np.unique(code, return_inverse=True, return_counts=True)
        pair = values >> 32 if some is None else some[values >> 32]
        bound = self.bound[pair % len(self.text)]
        near = np.flatnonzero((n >= bound)[group])
        # an item's q-gram counts once, however often the band has it
        longest = int(self.size.max()) + 1
        once = np.unique(group[near] * longest + np.tile(place, 2)[near]) // longest
        n = np.bincount(once, minlength=len(values))
        ok = n >= bound
        values, pair = values[ok], pair[ok]
        return np.stack([pair // len(self.text), pair % len(self.text), (values & ((1 << 32) - 1)) - 1], 1)

    def _merged(self, c: np.ndarray, length: np.ndarray) -> np.ndarray:
        w, e, size = 2 * self.edits[c[:, 1]] + 1, self.edits[c[:, 1]], self.size[c[:, 1]]
        low, high = c[:, 2] * w - size - e, (c[:, 2] + 2) * w - size + e
        # a run of neighbouring bands, cut every few
        first = np.ones(len(c), bool)
        first[1:] = (c[1:, 0] != c[:-1, 0]) | (c[1:, 1] != c[:-1, 1]) | (c[1:, 2] > c[:-1, 2] + 2)
        run = np.flatnonzero(first)[np.cumsum(first) - 1] if len(c) else first
        first |= (np.arange(len(c)) - run) % RUN == 0
        start = np.flatnonzero(first)
        end = np.append(start[1:], len(c)) - 1 if len(c) else start
        return np.stack([c[start, 0], c[start, 1], np.maximum(low[start], 0), np.minimum(high[end], length[c[start, 0]])], 1)


def align(item: np.ndarray, region: np.ndarray, most: int) -> tuple[int, int, int]:
    """(edits, start, end) of the best occurrence of the item inside the region, or (most + 1, 0, 0)."""
    return align_all([item], [region], [most])[0]


def align_all(items: list[np.ndarray], regions: list[np.ndarray], most: list[int]) -> list[tuple[int, int, int]]:
    """Alignments side by side: row i of the table is the item's prefix, columns are diagonals of the region."""
    c = len(items)
    if not c:
        return []
    n = np.array([len(x) for x in items])
    m = np.array([len(x) for x in regions])
    e = np.array(most)
    width = int((m - n + 2 * e + 1).clip(1).max())  # diagonals -e .. m - n + e
    rows = int(n.max())
    it = np.zeros((c, rows), np.uint8)
    for k, x in enumerate(items):
        it[k, : len(x)] = x
    pad = int(e.max()) + 1
    text = np.full((c, rows + width + 2 * pad + 2), 255, np.uint8)
    for k, x in enumerate(regions):
        text[k, pad : pad + len(x)] = x
    big = 1 << 20
    diagonals = np.arange(width)[None, :] - e[:, None]  # of each column
    cost = np.where((diagonals >= 0) & (diagonals <= m[:, None]), 0, big)
    start = np.where(cost == 0, diagonals, 0)
    best = np.full(c, big)
    found = np.zeros((c, 2), np.int64)
    steps = np.arange(width)

    def close(i: int):
        ended = np.flatnonzero(n == i)
        if len(ended):
            k = cost[ended].argmin(1)
            best[ended] = cost[ended, k]
            found[ended, 0] = start[ended, k]
            found[ended, 1] = i + diagonals[ended, k]

    close(0)
    base = pad - e
    for i in range(1, rows + 1):
        j = i + diagonals  # end in the region
        take = np.take_along_axis(text, np.clip(base[:, None] + (i - 1) + steps[None, :], 0, text.shape[1] - 1), 1)
        same = cost + (take != it[:, i - 1 : i])
        same = np.where((j >= 1) & (j <= m[:, None]), same, big)
        drop = np.full_like(cost, big)  # item byte without partner: from the diagonal to the right
        drop[:, :-1] = cost[:, 1:] + 1
        drop = np.where((j >= 0) & (j <= m[:, None]), drop, big)
        from_start = np.zeros_like(start)
        from_start[:, :-1] = start[:, 1:]
        better = drop < same
        cost = np.where(better, drop, same)
        start = np.where(better, from_start, start)
        # region byte without partner: along the row, as a running minimum that carries where it comes from
        run = np.minimum.accumulate(((cost - steps[None, :]) << 32) + steps[None, :], 1)
        source = run & 0xFFFFFFFF
        along = (run >> 32) + steps[None, :]
        use = along < cost
        cost = np.where(use, along, cost)
        start = np.where(use, np.take_along_axis(start, source, 1), start)
        cost = np.where((j >= 0) & (j <= m[:, None]), cost, big)
        close(i)
    return [(int(b), int(s), int(t)) if b <= x else (int(x) + 1, 0, 0) for b, (s, t), x in zip(best, found, most)]


def leaks(documents: DataFrame, benchmark: DataFrame, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", q: int = Q, share: float = EDIT_SHARE) -> DataFrame:
    """(doc_id, item_id, edits, start, end): the best occurrence of an item in each document that holds it.

    ``start`` and ``end`` count bytes of the folded text.
    """
    rows = documents.select(F.col(f"`{doc_id}`").cast("long").alias("doc_id"), text_of(documents, text).alias("text"))
    out = None
    for items in _parts(benchmark, item_id, item_text):
        found = _leaks_of(rows, items, q, share)
        out = found if out is None else out.unionByName(found)
    return out


def _parts(benchmark: DataFrame, item_id: str, item_text: str) -> Iterator[list[tuple]]:
    """The items as lists of (id, text) of at most about MOST_ITEM_BYTES of text each; one list if there are none."""
    own = benchmark.select(F.col(f"`{item_id}`").cast("long").alias("item_id"), text_of(benchmark, item_text).alias("text")).where(F.col("text") != "")
    total = own.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    parts = int(total // MOST_ITEM_BYTES) + 1
    for part in range(parts):
        mine = own.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part) if parts > 1 else own
        yield sorted((tuple(r) for r in mine.collect()), key=lambda r: (r[0] is None, r[0] or 0, r[1]))


def _index(shared, made: list, q: int, share: float) -> Items:
    """The items' index, made once in a task."""
    if not made:
        made.append(Items([i for i, _ in shared.value], [t for _, t in shared.value], q, share))
    return made[0]


def _leaks_of(rows: DataFrame, items: list[tuple], q: int, share: float) -> DataFrame:
    ship(rows.sparkSession)
    shared = rows.sparkSession.sparkContext.broadcast(items)  # at most about MOST_ITEM_BYTES of text
    made: list[Items] = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = _index(shared, made, q, share)
        for batch in batches:
            names = batch.column("doc_id").to_pylist()
            data, offsets = text_bytes(batch.column("text"))
            for i, j in slices(offsets):
                hits = [(names[i + d], name, *more) for d, k, *more in find(index, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]) for name in index.names[k]]
                yield pa.RecordBatch.from_arrays([pa.array([h[c] for h in hits], pa.int64()) for c in range(5)], ["doc_id", "item_id", "edits", "start", "end"])

    return rows.mapInArrow(run, "doc_id long, item_id long, edits long, start long, end long")


def find(index: Items, data: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int, int, int, int]]:
    """(doc, item, edits, start, end) of the verified occurrences, the best of each pair."""
    b, at, _ = folded(data, offsets)
    best: dict[tuple[int, int], tuple[int, int, int]] = {}
    for region in index.regions(b, at):
        unlike: list[tuple[int, int, int, np.ndarray]] = []
        for d, k, s, t in region.tolist():
            own = b[at[d] + s : min(at[d + 1], at[d] + t + index.size[k] + index.edits[k])]
            p = own.tobytes().find(index.text[k])
            if p >= 0:
                value = (0, s + p, s + p + len(index.text[k]))
                best[d, k] = min(best.get((d, k), value), value)
            elif index.edits[k]:
                unlike.append((d, k, s, own))
        # alignments of like size side by side, in tables of bounded size
        unlike.sort(key=lambda x: (len(x[3]), x[1]))
        lo = 0
        while lo < len(unlike):
            hi, widest = lo, 0
            while hi < len(unlike):
                widest = max(widest, len(unlike[hi][3]) + int(index.size[unlike[hi][1]]))
                if hi > lo and (hi - lo + 1) * widest > CELLS:
                    break
                hi += 1
            some = [x for x in unlike[lo:hi] if best.get(x[:2], (1,))[0]]
            done = align_all([index.bytes[k] for _, k, _, _ in some], [r for *_, r in some], [int(index.edits[k]) for _, k, _, _ in some])
            for (d, k, s, _), (edits, x, y) in zip(some, done):
                if edits <= index.edits[k]:
                    value = (edits, s + x, s + y)
                    best[d, k] = min(best.get((d, k), value), value)
            lo = hi
    return [(d, k, *v) for (d, k), v in sorted(best.items())]


def leak_table(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, edits, start and end of every leak."""
    return leaks(documents, benchmark)


def keep_clean(documents: DataFrame, benchmark: DataFrame, q: int = Q, share: float = EDIT_SHARE, text: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """Pipeline stage: documents less those that hold an item, with all their columns; each row is judged where it lies."""
    ship(documents.sparkSession)
    out = documents
    for items in _parts(benchmark, item_id, item_text):
        out = out.mapInArrow(_filter(documents.sparkSession.sparkContext.broadcast(items), documents.columns.index(text), q, share), documents.schema)
    return out


def _filter(shared, at: int, q: int, share: float):
    made: list[Items] = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = _index(shared, made, q, share)
        for batch in batches:
            data, offsets = text_bytes(batch.column(at).cast(pa.large_string()))
            clean = np.ones(batch.num_rows, bool)
            for i, j in slices(offsets):
                for d, *_ in find(index, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]):
                    clean[i + d] = False
            yield batch.filter(pa.array(clean))

    return run
