"""Line deduplication by a fixed-depth log-template tree (operator 10, DataFrame functions only).

A text is cut into units: its lines, and the sentences of lines that hold several (a sentence ends in ``.``, ``!`` or
``?`` before a blank; what is shorter than ``SENTENCE`` characters stays with its neighbour). A unit's place in the tree
is its number of tokens, then its ``DEPTH`` leading tokens, then the tokens that its template keeps fixed. Tokens with
digits are variable fields everywhere. The other tokens of a line that is one unit are dealt to ``PARTS`` parts in
order, and each of its templates lets one part vary: two lines of any length share a template if they have the same
place and all their differences lie in one part, so three quarters of their tokens agree. One more template keeps all
tokens; a sentence among others has that one alone, so a passage's sentences align whatever stands around them.

A template recurs if two different texts have it and its occurrences beyond the first hold ``REPEATED`` tokens
together: a unit of eight tokens or more recurs from two texts on, a shorter one from three occurrences. A recurring template stays in its
owner, the text with the least id. A unit goes if one of its templates recurs and its text owns none of them; so
every recurring template, and every recurring sentence, is left in some text, and what differs from it in more than one
part is not touched. Copies of one text count as occurrences and share what happens to them.

Texts are named by 64-bit and templates by 60-bit fingerprints.

Defined results: null text counts as empty; units of fewer than ``LEAST_TOKENS`` blank-separated tokens always stay; a
text that loses nothing keeps its bytes; one that loses something also loses blanks and line breaks at its end, and a
line of several units that all go leaves its line break; null ids order first, and texts of one least id share what they
own; repeated rows stay repeated; columns of any name are kept; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellbound.llm.common import salted_join, spare_names, text_of, written

LEAST_TOKENS, DEPTH, PARTS, REPEATED, SENTENCE = 5, 2, 4, 8, 20
WILD = "<*>"
#: A token that holds a digit, from its start on (possessive, so linear in the line).
VARIABLE = r"(?<![^ \t\r\f])[^ \t\r\f0-9]*+[0-9][^ \t\r\f]*+"
GAP = r"[ \t\r\f]{2,}|[\t\r\f]"
#: The blank between two sentences of a line that are long enough.
CUT = rf"[ \t](?<=[.!?][ \t])(?<=[^.!?]{{{SENTENCE}}}[.!?][ \t])(?=(?s:.{{{SENTENCE}}}))"
#: The four low bits of a template: its number of tokens less one, up to what the rule asks for.
BITS = 4
NO_ID = -(1 << 63)


def units_of(text: Column) -> Column:
    """Array of (s, alone, ends): the units of a text, whether each is a line of its own, and whether it ends one."""
    lines = F.transform(F.split(text, "\n"), lambda line: F.split(line, CUT))
    cells = lambda p: F.transform(p, lambda s, i: F.struct(s.alias("s"), (F.size(p) == 1).alias("alone"), (i == F.size(p) - 1).alias("ends")))
    return F.flatten(F.transform(lines, cells))


def tokens_of(unit: Column) -> Column:
    masked = F.when(unit.rlike("[0-9]"), F.regexp_replace(unit, VARIABLE, WILD)).otherwise(unit)
    return F.split(F.trim(F.regexp_replace(masked, GAP, " ")), " ")


def unit_templates(documents: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(tid, doc, at, templates): a row for each unit; templates is null where there are too few tokens. ``tid`` names the text."""
    body = text_of(documents, text)
    doc = F.coalesce(F.col(f"`{doc_id}`").cast("long"), F.lit(NO_ID))
    rows = documents.select(doc.alias("doc"), F.xxhash64(body).alias("tid"), F.posexplode(units_of(body)).alias("at", "u"))
    rows = rows.select("tid", "doc", "at", F.col("u.alone").alias("alone"), tokens_of(F.col("u.s")).alias("w"))
    n, w = F.size("w"), F.col("w")
    rest = n - DEPTH
    edge = lambda j: F.floor((rest * j + PARTS - 1) / PARTS).cast("int")
    own = [F.xxhash64(F.slice(w, edge(j) + DEPTH + 1, edge(j + 1) - edge(j))) for j in range(PARTS)]
    rows = rows.select("tid", "doc", "at", "alone", n.alias("n"), F.xxhash64(w).alias("whole"), F.when((n >= LEAST_TOKENS) & F.col("alone"), F.array(F.xxhash64(F.slice(w, 1, DEPTH)), *own)).alias("p"))
    low = F.least(F.col("n"), F.lit(1 << BITS)) - 1
    named = lambda *key: F.shiftleft(F.xxhash64(*key), BITS).bitwiseOR(low.cast("long"))
    part = lambda j: F.get("p", F.lit(j))
    whole = named(F.lit(PARTS), F.col("n"), F.col("whole"))
    each = [named(F.lit(j), F.col("n"), part(0), *[part(i + 1) for i in range(PARTS) if i != j]) for j in range(PARTS)]
    return rows.select("tid", "doc", "at", F.when(F.col("n") >= LEAST_TOKENS, F.when(F.col("alone"), F.array(whole, *each)).otherwise(F.array(whole))).alias("templates"))


def recurring(rows: DataFrame, repeated: int = REPEATED) -> DataFrame:
    """(template, first): the templates that recur, and the least id that has them. Rows (template, tid, doc)."""
    stat = rows.groupBy("template").agg(F.count("*").alias("often"), F.min("tid").alias("low"), F.max("tid").alias("high"), F.min("doc").alias("first"))
    tokens = F.col("template").bitwiseAND(F.lit((1 << BITS) - 1)) + 1
    return stat.where((F.col("low") != F.col("high")) & ((F.col("often") - 1) * tokens >= repeated)).select("template", "first")


def dropped_units(templates: DataFrame, repeated: int = REPEATED) -> DataFrame:
    """(tid, at): the units that go."""
    rows = templates.select("tid", "doc", "at", F.explode("templates").alias("template"))
    hits = salted_join(rows, recurring(rows, repeated), "template", "tid")
    return hits.groupBy("tid", "at").agg(F.max((F.col("doc") == F.col("first")).cast("int")).alias("own")).where("own = 0").select("tid", "at")


def dedup_lines(documents: DataFrame, repeated: int = REPEATED, count: str = "n_dropped", doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """All columns of ``documents`` with text rewritten, and how many units went (a column of that name is replaced)."""
    tid, gone, clean, lost = spare_names(documents, "tid", "gone", "clean", "lost")
    templates = written(unit_templates(documents, doc_id, text), "templates")  # read twice, parsed once
    lists = dropped_units(templates, repeated).groupBy(F.col("tid").alias(tid)).agg(F.sort_array(F.collect_list("at")).alias(gone))
    body = text_of(documents, text)
    # texts too short for a template can't lose anything: they are spread instead of meeting in one task
    name = F.when(F.octet_length(body) < 2 * LEAST_TOKENS - 1, F.xxhash64(F.lit("none"), F.col(f"`{doc_id}`"))).otherwise(F.xxhash64(body))
    joined = documents.withColumn(tid, name).join(lists, tid, "left")
    # lambda variables hold the units and flags, so that they are made once for each text; the generator keeps filters above it
    own = F.struct(F.col(f"`{text}`").alias("text"), F.when(F.col(gone).isNotNull(), F.struct(units_of(text_of(joined, text)).alias("units"), flags(F.col(gone)).alias("gone"))).alias("cut"))
    rewritten = lambda x: F.struct(F.when(x["cut"].isNull(), x["text"]).otherwise(left_of(x["cut"]["units"], x["cut"]["gone"])).alias(clean), F.coalesce(F.size(F.filter(x["cut"]["gone"], lambda g: g)), F.lit(0)).cast("long").alias(lost))
    out = joined.select(*[f"`{c}`" for c in documents.columns], F.inline(F.transform(F.array(own), rewritten)))
    kept = [F.col(clean).alias(c) if c == text else F.col(f"`{c}`") for c in documents.columns if c.lower() != count.lower()]
    return out.select(*kept, F.greatest(F.col(lost), F.lit(0)).cast("long").alias(count))  # the size of null may be -1


def left_of(units: Column, gone: Column) -> Column:
    """What is left of a text without the units that go."""
    last = F.size(units) - 1
    goes = lambda i: F.coalesce(F.get(gone, i), F.lit(False))
    cell = lambda u, i: F.when(goes(i), F.when(u["ends"] & ~u["alone"], "\n").otherwise("")).otherwise(F.concat(u["s"], F.when(i == last, "").when(u["ends"], "\n").otherwise(" ")))
    return F.rtrim(F.array_join(F.transform(units, cell), ""), F.lit(" \n"))


def flags(at: Column) -> Column:
    """Ascending places as an array of booleans that reaches up to the last of them."""
    before = lambda i: F.when(i > 0, F.get(at, i - 1)).otherwise(-1)
    return F.flatten(F.transform(at, lambda x, i: F.concat(F.array_repeat(F.lit(False), x - before(i) - 1), F.array(F.lit(True)))))


def line_table(documents: DataFrame) -> DataFrame:
    """doc_id, n_dropped and the cleaned text of every document."""
    return dedup_lines(documents.select("doc_id", "text")).select("doc_id", "n_dropped", F.coalesce("text", F.lit("")).alias("text"))


def clean_lines(documents: DataFrame) -> DataFrame:
    """Pipeline stage: documents with cleaned text (n_chars follows it), less those of which nothing was left."""
    (lost,) = spare_names(documents, "lost_units")
    out = dedup_lines(documents, count=lost)
    out = out.where((F.col(lost) == 0) | F.col("text").rlike(r"\S"))
    if "n_chars" in documents.columns:
        out = out.withColumn("n_chars", F.when(F.col(lost) > 0, F.length("text").cast(documents.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(*[f"`{c}`" for c in documents.columns])


#: The same rows by comparing whole template strings instead of hashes of them.
LINE_SQL = f"""
WITH own AS (SELECT coalesce(text, '') AS body, count(*) AS copies, min(doc_id) AS first_id FROM documents GROUP BY 1),
l AS (SELECT body, unnest(string_split(body, chr(10))) AS line, generate_subscripts(string_split(body, chr(10)), 1) AS ln FROM own),
e AS (SELECT body, ln, regexp_replace(line, '([.!?])([ \\t])', '\\1' || chr(2) || '\\2', 'g') AS line FROM l),
m AS (SELECT body, ln, replace(regexp_replace(line, '([^.!?' || chr(2) || ']{{{SENTENCE}}}[.!?])' || chr(2), '\\1' || chr(1), 'g'), chr(2), '') AS line FROM e),
p AS (SELECT body, ln, string_split(regexp_replace(line, chr(1) || '[ \\t]', chr(1), 'g'), chr(1)) AS p FROM m),
q AS (SELECT body, ln, CASE WHEN len(p) > 1 AND length(p[-1]) < {SENTENCE} THEN list_concat(p[1:len(p) - 2], [p[-2] || ' ' || p[-1]]) ELSE p END AS p FROM p),
u AS (SELECT body, ln, len(p) = 1 AS alone, len(p) AS parts, unnest(p) AS s, generate_subscripts(p, 1) AS k FROM q),
c AS (SELECT body, ln, alone, k = parts AS ends, s, row_number() OVER (PARTITION BY body ORDER BY ln, k) AS pos, count(*) OVER (PARTITION BY body) AS n_units FROM u),
w AS (SELECT body, pos, alone, list_transform(string_split_regex(trim(regexp_replace(s, '[ \\t\\r\\f]+', ' ', 'g'), ' '), ' '),
        lambda t: CASE WHEN regexp_matches(t, '[0-9]') THEN '{WILD}' ELSE t END) AS w FROM c),
t AS (SELECT body, pos, len(w) AS n, unnest(list_transform(CASE WHEN alone THEN range(0, {PARTS + 1}) ELSE [{PARTS}] END,
        lambda j: len(w) || ' ' || j || ' ' || array_to_string(list_filter(w, lambda x, i: i <= {DEPTH} OR ((i - {DEPTH + 1}) * {PARTS}) // (len(w) - {DEPTH}) <> j), ' '))) AS template
      FROM w WHERE len(w) >= {LEAST_TOKENS}),
r AS (SELECT template, min(first_id) AS first_id FROM t JOIN own USING (body) GROUP BY template
      HAVING count(DISTINCT body) > 1 AND (sum(copies) - 1) * least(min(n), {1 << BITS}) >= {REPEATED}),
x AS (SELECT t.body, t.pos FROM t JOIN r USING (template) JOIN own USING (body) GROUP BY t.body, t.pos HAVING NOT bool_or(own.first_id = r.first_id)),
f AS (SELECT c.body, n_units, count(x.pos) AS n_dropped, string_agg(
        CASE WHEN x.pos IS NULL THEN s || CASE WHEN c.pos = n_units THEN '' WHEN ends THEN chr(10) ELSE ' ' END WHEN ends AND NOT alone THEN chr(10) ELSE '' END, '' ORDER BY c.pos) AS clean
      FROM c LEFT JOIN x ON c.body = x.body AND c.pos = x.pos GROUP BY c.body, n_units)
SELECT doc_id, n_dropped::BIGINT AS n_dropped, CASE WHEN n_dropped = 0 THEN body ELSE rtrim(clean, ' ' || chr(10)) END AS text
FROM documents JOIN f ON coalesce(text, '') = f.body
"""
