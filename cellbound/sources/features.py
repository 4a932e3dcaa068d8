"""Feature extraction: every feature type as (object_id, vec), in Spark and as DuckDB SQL (R2); 21 types of 3 to 560 dimensions."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cellbound.sources.tables import load, ship

LETTERS = "abcdefghijklmnopqrstuvwxyz"


def _embedding(first: int, n: int):
    def extract(spark: SparkSession, d: str) -> DataFrame:
        return load(spark, d, "embeddings").select(F.col("vec_id").alias("object_id"), F.slice(F.col("embedding").cast("array<double>"), first, n).alias("vec"))

    return extract, f"SELECT vec_id AS object_id, CAST(embedding AS DOUBLE[])[{first}:{first + n - 1}] AS vec FROM embeddings"


def _cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


_MOMENTS: dict[tuple, tuple] = {}


def _scaled(rows: DataFrame, d: str, names: list[str]) -> DataFrame:
    """Each column less its mean over its population deviation.

    Sums of doubles vary in the last bit with the order of tasks, and equal values must stay on their grid line in every job,
    so the two numbers of each column are found once and kept on the driver for the session.
    """
    key = (rows.sparkSession.sparkContext.applicationId, d, *names)
    if key not in _MOMENTS:
        _MOMENTS[key] = tuple(rows.agg(*[x for c in names for x in (F.avg(c), F.stddev_pop(c))]).first())
    m = [F.lit(x).cast("double") for x in _MOMENTS[key]]
    return rows.select("object_id", F.array(*[(F.col(c) - m[2 * i]) / m[2 * i + 1] for i, c in enumerate(names)]).alias("vec"))


def _scaled_sql(inner: str, names: list[str]) -> str:
    stat = ", ".join(f"avg({c}) AS m_{c}, stddev_pop({c}) AS s_{c}" for c in names)
    return f"SELECT object_id, [{', '.join(f'(({c} - m_{c}) / s_{c})::DOUBLE' for c in names)}] AS vec FROM ({inner}) r, (SELECT {stat} FROM ({inner}) r2) st"


ORDER_COLUMNS = ["price", "day", "lines", "quantity", "extended", "discount", "tax", "lag_lo", "lag_hi"]


def order_rows(spark: SparkSession, d: str) -> DataFrame:
    """Raw numbers of each order that has lines, one row for a key even where ``orders`` repeats it; money as integer cents before averaging."""
    o, li = load(spark, d, "orders"), load(spark, d, "lineitem")
    lag = F.datediff(F.col("l_shipdate").cast("date"), F.col("o_orderdate").cast("date"))
    joined = li.join(o, li["l_orderkey"] == o["o_orderkey"])
    g = joined.groupBy(F.col("o_orderkey").alias("object_id")).agg(
        F.max("o_totalprice").alias("price"), F.max(F.unix_date(F.col("o_orderdate").cast("date"))).alias("d0"), F.count("*").alias("n"), F.sum(F.round("l_quantity").cast("long")).alias("q"), F.sum(_cents("l_extendedprice")).alias("e"), F.sum(_cents("l_discount")).alias("di"), F.sum(_cents("l_tax")).alias("t"), F.min(lag).alias("lo"), F.max(lag).alias("hi")
    )
    n = F.col("n").cast("double")
    return g.select("object_id", "price", F.col("d0").cast("double").alias("day"), n.alias("lines"), F.col("q").cast("double").alias("quantity"), (F.col("e") / n).alias("extended"), (F.col("di") / n).alias("discount"), (F.col("t") / n).alias("tax"), F.col("lo").cast("double").alias("lag_lo"), F.col("hi").cast("double").alias("lag_hi"))


ORDER_SQL = """SELECT o_orderkey AS object_id, max(o_totalprice) AS price, max(date_diff('day', DATE '1970-01-01', o_orderdate::DATE))::DOUBLE AS day,
 count(*)::DOUBLE AS lines, sum(round(l_quantity)::BIGINT)::DOUBLE AS quantity, sum(round(l_extendedprice * 100)::BIGINT)::DOUBLE / count(*) AS extended,
 sum(round(l_discount * 100)::BIGINT)::DOUBLE / count(*) AS discount, sum(round(l_tax * 100)::BIGINT)::DOUBLE / count(*) AS tax,
 min(date_diff('day', o_orderdate::DATE, l_shipdate::DATE))::DOUBLE AS lag_lo, max(date_diff('day', o_orderdate::DATE, l_shipdate::DATE))::DOUBLE AS lag_hi
 FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderkey"""

LINE_COLUMNS = ["quantity", "extended", "discount", "tax"]
_LINE_KEYS = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def line4(spark: SparkSession, d: str) -> DataFrame:
    """Lines have no key: a number by all columns is fine at this size; larger data bring their own."""
    rows = load(spark, d, "lineitem").withColumn("object_id", F.row_number().over(Window.orderBy(*_LINE_KEYS)).cast("long"))
    return _scaled(rows.select("object_id", F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("extended"), F.col("l_discount").alias("discount"), F.col("l_tax").alias("tax")), d, LINE_COLUMNS)


LINE_SQL = f"SELECT row_number() OVER (ORDER BY {', '.join(_LINE_KEYS)}) AS object_id, l_quantity AS quantity, l_extendedprice AS extended, l_discount AS discount, l_tax AS tax FROM lineitem"


def _count(text: Column, c: str) -> Column:
    return (F.length(text) - F.length(F.replace(text, F.lit(c), F.lit("")))).cast("double")


def text_vec(text: Column) -> Column:
    low = F.lower(text)
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    digits = F.length(text) - F.length(F.translate(text, "0123456789", ""))
    same = F.size(F.filter(F.split(text, ""), lambda ch: (ch != "") & (F.lower(ch) == ch)))
    parts = [_count(low, c) for c in LETTERS] + [_count(text, " "), digits.cast("double"), _count(text, "\n"), _count(text, ","), _count(text, "."), same.cast("double")]
    return F.array(*[p / n for p in parts])


def _sql_count(t: str, c: str) -> str:
    return f"(length({t}) - length(replace({t}, {c}, '')))::DOUBLE"


def text_vec_sql(t: str) -> str:
    n = f"greatest(length({t}), 1)::DOUBLE"
    parts = [_sql_count(f"lower({t})", f"'{c}'") for c in LETTERS] + [_sql_count(t, "' '"), f"(length({t}) - length(translate({t}, '0123456789', '')))::DOUBLE", _sql_count(t, "chr(10)"), _sql_count(t, "','"), _sql_count(t, "'.'"), f"len(list_filter(string_split({t}, ''), lambda ch: lower(ch) = ch))::DOUBLE"]
    return "[" + ", ".join(f"{p} / {n}" for p in parts) + "]"


def txt32(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "documents").select(F.col("doc_id").alias("object_id"), text_vec(F.col("text")).alias("vec"))


def doc9(spark: SparkSession, d: str) -> DataFrame:
    t = F.col("text")
    chars, blanks, breaks = F.length(t).cast("double"), _count(t, " "), _count(t, "\n")
    words = blanks + breaks + 1
    digits = (F.length(t) - F.length(F.translate(t, "0123456789", ""))).cast("double")
    upper = (F.length(t) - F.length(F.translate(t, LETTERS.upper(), ""))).cast("double")
    stops = (F.length(t) - F.length(F.translate(t, ".,;:!?", ""))).cast("double")
    kinds = sum((F.when(F.instr(F.lower(t), c) > 0, 1.0).otherwise(0.0) for c in LETTERS[1:]), F.when(F.instr(F.lower(t), "a") > 0, 1.0).otherwise(0.0))
    vec = F.array(F.log(chars + 1), F.log(words + 1), (chars - blanks - breaks) / words, breaks + 1, digits, upper, stops, kinds, _count(t, "@"))
    return load(spark, d, "documents").select(F.col("doc_id").alias("object_id"), vec.alias("vec"))


def _doc9_sql() -> str:
    b, k = _sql_count("text", "' '"), _sql_count("text", "chr(10)")
    w = f"({b} + {k} + 1)"
    tr = lambda s: f"(length(text) - length(translate(text, '{s}', '')))::DOUBLE"
    kinds = " + ".join(f"(CASE WHEN instr(lower(text), '{c}') > 0 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END)" for c in LETTERS)
    return f"SELECT doc_id AS object_id, [ln(length(text)::DOUBLE + 1), ln({w} + 1), (length(text)::DOUBLE - {b} - {k}) / {w}, {k} + 1, {tr('0123456789')}, {tr(LETTERS.upper())}, {tr('.,;:!?')}, {kinds}, {_sql_count('text', chr(39) + '@' + chr(39))}] AS vec FROM documents"


def page5(spark: SparkSession, d: str) -> DataFrame:
    h = F.col("html")
    tag = lambda x: _count(h, x) / len(x)
    return load(spark, d, "pages").select(F.col("page_id").alias("object_id"), F.array(F.length(h).cast("double"), tag("<p"), tag("<a "), tag("<li"), F.length("url").cast("double")).alias("vec"))


def _page5_sql() -> str:
    tag = lambda x: f"{_sql_count('html', repr(x))} / {len(x)}"
    return f"SELECT page_id AS object_id, [length(html)::DOUBLE, {tag('<p')}, {tag('<a ')}, {tag('<li')}, length(url)::DOUBLE] AS vec FROM pages"


EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def user8_of(events: DataFrame) -> DataFrame:
    """Counts of event types, mean and greatest value (in cents), mean hour, of each user."""
    n = F.count("*").cast("double")
    counts = [F.count_if(F.col("event_type") == t).cast("double") for t in EVENT_TYPES]
    return events.groupBy(F.col("user_id").alias("object_id")).agg(F.array(*counts, F.sum(_cents("value")) / n, F.max(_cents("value")).cast("double"), F.sum(F.hour("ts")) / n).alias("vec"))


def user8(spark: SparkSession, d: str) -> DataFrame:
    return user8_of(load(spark, d, "events"))


USER_SQL = f"SELECT user_id AS object_id, [{', '.join(f'(count(*) FILTER (WHERE event_type = {t!r}))::DOUBLE' for t in EVENT_TYPES)}, sum(round(value * 100)::BIGINT)::DOUBLE / count(*), max(round(value * 100)::BIGINT)::DOUBLE, sum(hour(ts))::DOUBLE / count(*)] AS vec FROM events GROUP BY user_id"


def conv6(spark: SparkSession, d: str) -> DataFrame:
    c = load(spark, d, "conversations")
    n = F.length("text")
    chars = lambda role: F.sum(F.when(F.col("role") == role, n).otherwise(0)).cast("double")
    return c.groupBy(F.col("conv_id").alias("object_id")).agg(F.array(F.count("*").cast("double"), chars("user"), chars("assistant"), F.count_if(F.col("role") == "system").cast("double"), F.sum(n) / F.count("*"), F.max(n).cast("double")).alias("vec"))


CONV_SQL = "SELECT conv_id AS object_id, [count(*)::DOUBLE, sum(CASE WHEN role = 'user' THEN length(text) ELSE 0 END)::DOUBLE, sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END)::DOUBLE, (count(*) FILTER (WHERE role = 'system'))::DOUBLE, sum(length(text))::DOUBLE / count(*), max(length(text))::DOUBLE] AS vec FROM conversations GROUP BY conv_id"


#: Printable ASCII and the line break.
SIGNS = [chr(c) for c in range(32, 127)] + ["\n"]


#: Rows whose dense vectors a task of Python holds at a time.
DENSE_ROWS = 1000


def _dense(rows: DataFrame, counted: Callable[[pa.Array], np.ndarray], width: int) -> DataFrame:
    """(object_id, vec): counts of each row's ``items`` over its ``n``, made for slices of rows; null where ``n`` is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, DENSE_ROWS):
                part = batch.slice(at, DENSE_ROWS)
                n = part.column("n").to_numpy(zero_copy_only=False)
                none = np.repeat(np.isnan(n), width)
                flat = pa.array((counted(part.column("items")) / n[:, None]).ravel(), pa.float64(), mask=none)
                offsets = pa.array(np.arange(len(n) + 1, dtype=np.int32) * width)
                yield pa.RecordBatch.from_arrays([part.column("object_id"), pa.ListArray.from_arrays(offsets, flat)], ["object_id", "vec"])

    ship(rows.sparkSession)
    return rows.select("object_id", F.col("n").cast("double").alias("n"), "items").mapInArrow(run, f"object_id {rows.schema['object_id'].dataType.simpleString()}, vec array<double>")


def _sign_counts(texts: pa.Array) -> np.ndarray:
    """Signs are single bytes of UTF-8, and no byte of another character is one of them."""
    held = texts.cast(pa.large_binary()).fill_null(b"")
    sizes = pc.binary_length(held).to_numpy()
    _, offsets, data = held.buffers()
    first = np.frombuffer(offsets, np.int64)[held.offset] if len(held) else 0
    codes = np.frombuffer(data, np.uint8)[first : first + sizes.sum()] if data is not None else np.zeros(0, np.uint8)
    out = np.zeros((len(held), 256))
    at = 0
    for i, size in enumerate(sizes):
        out[i] = np.bincount(codes[at : at + size], minlength=256)
        at += size
    return out[:, [ord(c) for c in SIGNS]]


def signs96(spark: SparkSession, d: str) -> DataFrame:
    """Share of each sign in a document's text."""
    t = F.col("text")
    n = F.when(t.isNotNull(), F.greatest(F.length(t), F.lit(1)))
    return _dense(load(spark, d, "documents").select(F.col("doc_id").alias("object_id"), n.alias("n"), t.alias("items")), _sign_counts, len(SIGNS))


def _signs96_sql() -> str:
    parts = [f"{_sql_count('text', f'chr({ord(c)})')} / greatest(length(text), 1)::DOUBLE" for c in SIGNS]
    return f"SELECT doc_id AS object_id, [{', '.join(parts)}] AS vec FROM documents"


@lru_cache(1 << 16)
def _bucket(word: str, width: int) -> int:
    return int(hashlib.md5(word.encode()).hexdigest()[:6], 16) % width


def _hashed(width: int):
    """Shares of a document's words (runs of a-z) in ``width`` buckets by hash; zeros without words."""

    def counted(words: pa.Array) -> np.ndarray:
        flat = words.flatten().dictionary_encode()
        bucket = np.array([_bucket(w, width) for w in flat.dictionary.to_pylist()], np.int64)
        row = np.repeat(np.arange(len(words)), pc.list_value_length(words).fill_null(0).to_numpy())
        cells = row * width + bucket[flat.indices.to_numpy()] if len(flat) else row
        return np.bincount(cells, minlength=len(words) * width).reshape(len(words), width)

    def extract(spark: SparkSession, d: str) -> DataFrame:
        words = F.filter(F.split(F.lower("text"), "[^a-z]+"), lambda w: w != "")
        docs = load(spark, d, "documents").select(F.col("doc_id").alias("object_id"), words.alias("items"))
        return _dense(docs.withColumn("n", F.greatest(F.size("items"), F.lit(1))), counted, width)

    sql = (
        f"SELECT doc_id AS object_id, list(coalesce(share, 0.0::DOUBLE) ORDER BY j) AS vec FROM documents CROSS JOIN range({width}) r(j) LEFT JOIN (SELECT doc_id AS id, b, count(*)::DOUBLE / max(n) AS share FROM "
        f"(SELECT doc_id, len(ws) AS n, ('0x' || substr(md5(w), 1, 6))::BIGINT % {width} AS b FROM (SELECT doc_id, ws, unnest(ws) AS w FROM (SELECT doc_id, list_filter(string_split_regex(lower(text), '[^a-z]+'), lambda x: x <> '') AS ws FROM documents) x1) x2) x3 GROUP BY doc_id, b) x4 ON id = doc_id AND b = j GROUP BY doc_id"
    )
    return extract, sql


def page32(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "pages").select(F.col("page_id").alias("object_id"), text_vec(F.col("html")).alias("vec"))


def _profile(parts: int, of, of_sql: str):
    """Counts of a user's events by a number of parts of their time."""

    def extract(spark: SparkSession, d: str) -> DataFrame:
        e = load(spark, d, "events").select(F.col("user_id").alias("object_id"), of(F.col("ts")).alias("p"))
        return e.groupBy("object_id").agg(F.array(*[F.count_if(F.col("p") == j).cast("double") for j in range(parts)]).alias("vec"))

    return extract, f"SELECT user_id AS object_id, [{', '.join(f'(count(*) FILTER (WHERE {of_sql} = {j}))::DOUBLE' for j in range(parts))}] AS vec FROM events GROUP BY user_id"


def cust4(spark: SparkSession, d: str) -> DataFrame:
    """Balance in cents, nation, number of orders and their total in cents, of each customer."""
    o = load(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n"), F.sum(_cents("o_totalprice")).alias("t"))
    c = load(spark, d, "customer").join(o, "c_custkey", "left")
    return c.select(F.col("c_custkey").alias("object_id"), F.array(_cents("c_acctbal").cast("double"), F.col("c_nationkey").cast("double"), F.coalesce("n", F.lit(0)).cast("double"), F.coalesce("t", F.lit(0)).cast("double")).alias("vec"))


CUST_SQL = "SELECT c_custkey AS object_id, [round(c_acctbal * 100)::BIGINT::DOUBLE, c_nationkey::DOUBLE, coalesce(n, 0)::DOUBLE, coalesce(t, 0)::DOUBLE] AS vec FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n, sum(round(o_totalprice * 100)::BIGINT) AS t FROM orders GROUP BY o_custkey) o ON o_custkey = c_custkey"


def part3(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").select(F.col("p_partkey").alias("object_id"), F.array(F.col("p_size").cast("double"), _cents("p_retailprice").cast("double"), F.length("p_name").cast("double")).alias("vec"))


PART_SQL = "SELECT p_partkey AS object_id, [p_size::DOUBLE, round(p_retailprice * 100)::BIGINT::DOUBLE, length(p_name)::DOUBLE] AS vec FROM part"


def _folded(width: int):
    """Sums of neighbouring components of the embedding."""
    step = 64 // width

    def extract(spark: SparkSession, d: str) -> DataFrame:
        v = F.col("embedding").cast("array<double>")
        sums = [sum((v[j * step + i] for i in range(1, step)), v[j * step]) for j in range(width)]
        return load(spark, d, "embeddings").select(F.col("vec_id").alias("object_id"), F.array(*sums).alias("vec"))

    each = ["(" + " + ".join(f"embedding[{j * step + i + 1}]::DOUBLE" for i in range(step)) + ")" for j in range(width)]
    return extract, f"SELECT vec_id AS object_id, [{', '.join(each)}] AS vec FROM embeddings"


FEATURES = {
    "e64": _embedding(1, 64), "e45": _embedding(1, 45), "e9": _embedding(1, 9), "e30": _embedding(35, 30),
    "ord9": (lambda s, d: _scaled(order_rows(s, d), d, ORDER_COLUMNS), _scaled_sql(ORDER_SQL, ORDER_COLUMNS)),
    "line4": (line4, _scaled_sql(LINE_SQL, LINE_COLUMNS)),
    "txt32": (txt32, f"SELECT doc_id AS object_id, {text_vec_sql('text')} AS vec FROM documents"),
    "doc9": (doc9, _doc9_sql()), "page5": (page5, _page5_sql()), "user8": (user8, USER_SQL), "conv6": (conv6, CONV_SQL),
    "signs96": (signs96, _signs96_sql()), "hash128": _hashed(128), "hash560": _hashed(560),
    "page32": (page32, f"SELECT page_id AS object_id, {text_vec_sql('html')} AS vec FROM pages"),
    "hour24": _profile(24, F.hour, "hour(ts)"), "week7": _profile(7, lambda c: F.dayofweek(c) - 1, "dayofweek(ts)"),
    "cust4": (cust4, CUST_SQL), "part3": (part3, PART_SQL), "fold16": _folded(16), "fold8": _folded(8),
}


def extract(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return FEATURES[name][0](spark, sf_dir)


def sql(name: str) -> str:
    return FEATURES[name][1]
