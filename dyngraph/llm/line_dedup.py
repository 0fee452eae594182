"""Removal of recurring line templates by a fixed-depth log-template tree.

Every line walks a tree of fixed depth: token count, then its first ``depth`` tokens, where
a token holding a digit counts as a variable field.  The leaf reached groups lines of the
same shape.  Inside a leaf a token stays literal at its position when it is supported by at
least ``min_docs`` documents there; every other token becomes a variable field too.  The
result is the line's template.  A template recurs when lines of at least ``min_docs``
different texts carry it and at least ``min_literal`` of its tokens are literal.

Support is counted over distinct texts, so exact copies of one document are one witness.
A document of which more than ``max_share`` of the line characters would vanish is a copy of
others rather than a carrier of boilerplate; it is left whole for the near-duplicate stage.

All of it is DataFrame expressions.  The tree is two aggregations with map-side combine
over narrow rows of 128-bit hashes; only lines in leaves that could recur have their tokens
exploded, so unique prose costs one row a line.  A very frequent line is one row per text
before anything is gathered, and no group is collected.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dyngraph.plans.durable import materialise

MIN_DOCS, DEPTH, MIN_TOKENS, MIN_LITERAL, MAX_SHARE = 10, 4, 4, 0.6, 0.5
FIELD = "<*>"


def _masked(line: str) -> Column:
    """Line with single spaces, tokens that hold a digit replaced; regular expressions run only where needed."""
    odd = F.lit(False)
    for c in "\t\r\f\x0b":
        odd = odd | F.contains(F.col(line), F.lit(c))
    flat = F.trim(F.when(odd, F.translate(line, "\t\r\f\x0b", "    ")).otherwise(F.col(line)))
    single = F.when(F.contains(flat, F.lit("  ")), F.regexp_replace(flat, " +", " ")).otherwise(flat)
    return F.when(F.col(line).rlike("[0-9]"), F.regexp_replace(single, "(?<![^ ])[^ 0-9]*+[0-9][^ ]*", FIELD)).otherwise(single)


def _key(*cols) -> Column:
    """128 bits that name a value: two hashes of different seeds, as 64 bits alone meet by chance in 10**10 lines."""
    return F.struct(F.xxhash64(*cols).alias("a"), F.xxhash64(F.lit(0x5EED), *cols).alias("b"))


def _exploded(docs: DataFrame) -> DataFrame:
    keyed = docs.filter("text is not null").select(_key("text").alias("text_key"), "text")
    return keyed.select("text_key", F.posexplode(F.split("text", "\n")).alias("pos", "line"))


def shapes(docs: DataFrame, depth: int = DEPTH, min_tokens: int = MIN_TOKENS) -> DataFrame:
    """documents -> (text_key, pos, chars, n, leaf, shape): one narrow row per line that is long enough."""
    masked = _exploded(docs).select("text_key", "pos", F.length("line").alias("chars"), _masked("line").alias("t"))
    n = F.when(F.col("t") == "", 0).otherwise(F.length("t") - F.length(F.replace("t", F.lit(" "), F.lit(""))) + 1)
    counted = masked.select("text_key", "pos", "chars", n.alias("n"), "t")
    # short lines go after the write: a filter here would be pushed below and mask every line twice
    rows = counted.select("text_key", "pos", "chars", "n", _key("n", F.substring_index("t", " ", depth)).alias("leaf"), _key("t").alias("shape"))
    return materialise(rows, "line-rows").filter(F.col("n") >= min_tokens)


def recurring_shapes(docs: DataFrame, lines: DataFrame, min_docs: int = MIN_DOCS, min_literal: float = MIN_LITERAL) -> DataFrame:
    """(shape, template): masked lines whose template recurs; ``lines`` are the shapes of ``docs``."""
    seen = materialise(lines.select("text_key", "leaf", "shape").distinct(), "line-shapes")
    leaves = seen.select("leaf", "text_key").distinct().groupBy("leaf").count().filter(F.col("count") >= min_docs).select("leaf")
    leaves = materialise(leaves, "line-leaves")
    held = materialise(lines.join(leaves, "leaf", "left_semi").groupBy("leaf", "shape", "n").agg(
        F.min(F.struct("text_key", "pos")).alias("at")).select("leaf", "shape", "n", "at.text_key", "at.pos"), "line-held")
    support = seen.join(leaves, "leaf", "left_semi").groupBy("shape").agg(F.count("*").alias("docs"))
    # one written line stands for each shape; only their texts are cut into tokens
    texts = docs.filter("text is not null").withColumn("__key", _key("text")).join(
        held.select(F.col("text_key").alias("__key")).distinct(), "__key", "left_semi").select("text")
    found = _exploded(texts).join(held, ["text_key", "pos"]).select("shape", "leaf", "n", F.split(_masked("line"), " ").alias("tokens"))
    words = materialise(found.dropDuplicates(["shape"]).join(support, "shape").select(
        "shape", "leaf", "n", "docs", F.posexplode("tokens").alias("at", "token")), "line-words")
    literal = (words.filter(F.col("token") != FIELD).groupBy("leaf", "at", "token").agg(F.sum("docs").alias("support"))
               .filter(F.col("support") >= min_docs).drop("support"))
    marked = words.join(literal.withColumn("literal", F.lit(True)), ["leaf", "at", "token"], "left")
    shown = F.when(F.col("literal"), F.col("token")).otherwise(F.lit(FIELD))
    named = marked.groupBy("shape", "leaf", "n").agg(
        F.count("literal").alias("literals"),
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("at", shown.alias("t")))), lambda x: x["t"]), " ").alias("template"))
    named = materialise(named.filter(F.col("literals") >= F.col("n") * F.lit(min_literal)), "line-templates")
    often = (seen.join(named.select("shape", "leaf", "template"), ["shape", "leaf"])
             .select("leaf", "template", "text_key").distinct()
             .groupBy("leaf", "template").count().filter(F.col("count") >= min_docs))
    return named.join(often, ["leaf", "template"]).select("shape", "template")


def templates(docs: DataFrame, depth: int = DEPTH, min_tokens: int = MIN_TOKENS, **how) -> DataFrame:
    """documents -> (template, shapes): the recurring templates with the number of masked lines each covers."""
    lines = shapes(docs, depth, min_tokens)
    return recurring_shapes(docs, lines, **how).groupBy("template").agg(F.count("*").alias("shapes"))


def drop_recurring_lines(docs: DataFrame, max_share: float = MAX_SHARE, min_docs: int = MIN_DOCS, depth: int = DEPTH,
                         min_tokens: int = MIN_TOKENS, min_literal: float = MIN_LITERAL) -> DataFrame:
    """documents -> same rows and columns, plus n_lines, n_dropped; text without recurring lines.

    Lines are separated by a line feed.  A null text stays null with 0 lines; an empty text is
    one empty line; lines of fewer than ``min_tokens`` tokens are never templates.  Repeated
    rows and equal texts are treated alike, extra columns are kept (one named like an output
    is replaced), an empty table gives none.
    ``n_chars``, where the table has it, follows the new text.
    """
    lines = shapes(docs, depth, min_tokens)
    bad = materialise(recurring_shapes(docs, lines, min_docs, min_literal).select("shape").distinct(), "line-recurring")
    hit = lines.join(bad, "shape", "left_semi").select("text_key", "pos", "chars").distinct()
    lost = hit.groupBy("text_key").agg(F.array_sort(F.collect_set("pos")).alias("__drop"), F.sum("chars").alias("__lost")).withColumnRenamed("text_key", "__key")
    lost = materialise(lost, "line-dropped")
    # a merge join at every size: the table of texts that lose lines grows with the corpus
    both = docs.withColumn("__key", _key("text")).join(lost.hint("merge"), "__key", "left")
    carrier = F.col("__lost") <= F.length(F.replace("text", F.lit("\n"), F.lit(""))) * F.lit(max_share)
    kept = F.filter(F.split("text", "\n"), lambda line, i: ~F.array_contains(F.col("__drop"), i))
    out = both.withColumn("__cut", F.coalesce(carrier, F.lit(False))).withColumn("__new", F.when(F.col("__cut"), F.array_join(kept, "\n")).otherwise(F.col("text")))
    n_lines = F.when(F.col("text").isNull(), F.lit(0)).otherwise(F.length("text") - F.length(F.replace("text", F.lit("\n"), F.lit(""))) + 1).cast("bigint")
    cols = [F.col("__new").alias("text") if c == "text"
            else F.length("__new").cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(c)
            for c in docs.columns if c not in ("n_lines", "n_dropped")]
    return out.select(*cols, n_lines.alias("n_lines"), F.when(F.col("__cut"), F.size("__drop")).otherwise(0).cast("bigint").alias("n_dropped"))


ORACLE = f"""
WITH t AS (SELECT DISTINCT text FROM documents WHERE text IS NOT NULL),
l AS (SELECT text, CAST(unnest(range(len(string_split(text, chr(10))))) AS BIGINT) AS pos,
             unnest(string_split(text, chr(10))) AS line FROM t),
m AS (SELECT text, pos, length(line) AS chars,
             list_transform(list_filter(string_split_regex(line, '[ \\t\\r\\f\\x0B]+'), lambda x: x <> ''),
                            lambda x: CASE WHEN regexp_matches(x, '[0-9]') THEN '{FIELD}' ELSE x END) AS tok FROM l),
s AS (SELECT text, pos, chars, len(tok) AS n, tok, list_slice(tok, 1, {DEPTH}) AS lead FROM m WHERE len(tok) >= {MIN_TOKENS}),
seen AS (SELECT DISTINCT text, n, lead, tok FROM s),
leaf AS (SELECT n, lead FROM seen GROUP BY n, lead HAVING count(DISTINCT text) >= {MIN_DOCS}),
held AS (SELECT n, lead, tok, count(*) AS docs FROM seen SEMI JOIN leaf USING (n, lead) GROUP BY ALL),
w AS (SELECT n, lead, tok, docs, unnest(range(n)) AS slot, unnest(tok) AS token FROM held),
lit AS (SELECT n, lead, slot, token FROM w WHERE token <> '{FIELD}' GROUP BY ALL HAVING sum(docs) >= {MIN_DOCS}),
tm AS (SELECT w.n, w.lead, w.tok, count(lit.token) AS literals,
              string_agg(coalesce(lit.token, '{FIELD}'), ' ' ORDER BY w.slot) AS template
       FROM w LEFT JOIN lit ON w.n = lit.n AND w.lead = lit.lead AND w.slot = lit.slot AND w.token = lit.token
       GROUP BY w.n, w.lead, w.tok),
good AS (SELECT * FROM tm WHERE literals >= n * {MIN_LITERAL}),
rec AS (SELECT n, lead, template FROM good JOIN seen USING (n, lead, tok)
        GROUP BY n, lead, template HAVING count(DISTINCT text) >= {MIN_DOCS}),
bad AS (SELECT n, tok FROM good SEMI JOIN rec USING (n, lead, template)),
lost AS (SELECT text, list(pos) AS drops, count(*) AS n_dropped, sum(chars) AS dc FROM s SEMI JOIN bad USING (n, tok) GROUP BY text),
fine AS (SELECT text, drops, n_dropped FROM lost WHERE dc <= length(replace(text, chr(10), '')) * {MAX_SHARE})
"""


ORACLE_ROWS = """
SELECT d.doc_id, CAST(CASE WHEN d.text IS NULL THEN 0 ELSE len(string_split(d.text, chr(10))) END AS BIGINT) AS n_lines,
       CAST(coalesce(f.n_dropped, 0) AS BIGINT) AS n_dropped,
       CASE WHEN f.text IS NULL THEN md5(d.text) ELSE md5(coalesce((
         SELECT string_agg(line, chr(10) ORDER BY pos) FROM l
         WHERE l.text = d.text AND NOT list_contains(f.drops, l.pos)), '')) END AS text_md5
FROM documents d LEFT JOIN fine f ON d.text = f.text
"""
