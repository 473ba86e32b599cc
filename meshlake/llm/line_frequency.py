"""Quality rules with cross-document line frequency, in DataFrame functions alone.

Lines are normalised (ASCII lower case, digits to 0, white space runs to one space, trimmed) and hashed.  For each host the number of distinct
documents (by text: copies of one text count once) that hold a line is counted; lines in more than
``max(line_docs, line_share * documents of the host)`` documents are boilerplate and are removed.  A document that removal leaves with
fewer than ``min_words`` words or less than ``min_left`` of its words is depleted and rejected.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"
SYMBOLS = r"[#*$%&|<>]"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
LINE_DOCS, LINE_SHARE, MIN_WORDS, MIN_LEFT = 20, 0.01, 10, 0.3


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once a row, also where nested lambdas use it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def normalised(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.translate(line, UPPER + "123456789", LOWER + "000000000"), GAP, " "))


def repeated_words(text: Column, width: int = 5) -> Column:
    """Words that lie in a window of ``width`` words found twice or more in the text; each occurrence counts, the first included."""

    def covered(at: Column) -> Column:  # at: ascending starts of the repeated windows
        step = F.transform(at, lambda x, j: F.least(F.lit(width), F.coalesce(F.get(at, j + 1) - x, F.lit(width))))
        return F.aggregate(step, F.lit(0).cast("long"), lambda s, x: s + x)

    def starts(order: Column) -> Column:  # order: (key, start) ascending
        same = lambda x, j: F.coalesce(F.get(order, j + 1)["k"] == x["k"], F.lit(False)) | ((j > 0) & F.coalesce(F.get(order, F.greatest(j - 1, F.lit(0)))["k"] == x["k"], F.lit(False)))
        return F.sort_array(F.filter(F.transform(order, lambda x, j: F.when(same(x, j), x["i"])), lambda i: i.isNotNull()))

    def windows(h: Column) -> Column:
        keys = F.transform(F.slice(h, F.lit(1), F.greatest(F.size(h) - (width - 1), F.lit(0))), lambda x, i: F.xxhash64(x, *(F.get(h, i + k) for k in range(1, width))))
        many = lambda k: let(F.sort_array(F.transform(k, lambda x, i: F.struct(x.alias("k"), i.alias("i")))), lambda order: let(starts(order), covered))
        return let(keys, lambda k: F.when(F.size(F.array_distinct(k)) == F.size(k), F.lit(0).cast("long")).otherwise(many(k)))

    return let(F.transform(F.regexp_extract_all(text, F.lit(f"({WORD})"), 1), lambda x: F.xxhash64(x)), windows)


def base_rules(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and base_failed; a null text is an empty one."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    out = docs.withColumns(
        {
            "n_words": F.regexp_count(text, F.lit(WORD)).cast("long"),
            "word_chars": F.char_length(F.regexp_replace(text, GAP, "")).cast("long"),
            "n_symbols": F.regexp_count(text, F.lit(SYMBOLS)).cast("long"),
            "n_dup_lines": let(F.filter(F.split(text, "\n", -1), lambda x: x.rlike(WORD)), lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
            "n_repeat_words": repeated_words(text),
        }
    )
    return out.withColumn("base_failed", (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20))


def _text_key(text: Column) -> list[Column]:
    return [F.xxhash64(text).alias("k1"), F.xxhash64(F.lit("second"), text).alias("k2")]


def host_lines(docs: DataFrame, host: Column, text_col: str = "text") -> DataFrame:
    """(host, k1, k2, h, w): each line with a word, as its document's key, its hash and its number of words."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    line = lambda x: F.struct(F.xxhash64(normalised(x)).alias("h"), F.regexp_count(x, F.lit(WORD)).alias("w"))
    each = docs.select(host.alias("host"), *_text_key(text), F.explode(F.transform(F.split(text, "\n", -1), line)).alias("x"))
    return each.select("host", "k1", "k2", "x.h", "x.w").where("w > 0")


def frequent_lines(docs: DataFrame, host: Column, text_col: str = "text", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE) -> DataFrame:
    """(host, h, docs) of the lines above the limits.  Counted in two steps, so that a line that is everywhere is summed before it is shuffled."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    once = host_lines(docs, host, text_col).groupBy("host", "h", "k1", "k2").agg(F.lit(1).alias("one"))
    counts = once.groupBy("host", "h").agg(F.count("*").alias("docs")).where(F.col("docs") > line_docs)
    sizes = docs.select(host.alias("host"), *_text_key(text)).groupBy("host", "k1", "k2").agg(F.lit(1).alias("one")).groupBy("host").agg(F.count("*").alias("of"))
    return counts.alias("c").join(sizes.alias("s"), F.col("c.host").eqNullSafe(F.col("s.host"))).where(F.col("docs") > F.col("of") * line_share).select("c.host", "h", "docs")


def line_frequency(docs: DataFrame, host: Column, id_col: str = "doc_id", text_col: str = "text", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE, min_words: int = MIN_WORDS, min_left: float = MIN_LEFT) -> DataFrame:
    """Every row's base figures and verdict: (doc_id, n_words, ..., base_failed, removed_words, kept).

    A null or empty text has no words and fails the base rules.  A null host is a host of its own.  Rows with equal ids, or equal in all columns, are
    each judged by their text, and copies get equal verdicts.  Extra columns are ignored; an empty table gives an empty result.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    narrow = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), host.cast("string").alias("host"))
    marked = frequent_lines(narrow, F.col("host"), "text", line_docs, line_share)
    hit = host_lines(narrow, F.col("host")).alias("l").join(marked.alias("m"), F.col("l.h").eqNullSafe(F.col("m.h")) & F.col("l.host").eqNullSafe(F.col("m.host")))
    # A text that is there n times is summed n times here; its rows are counted along and divided out.
    lost = hit.select("l.host", "k1", "k2", F.col("l.h").alias("h"), "w").groupBy("host", "k1", "k2").agg(F.sum("w").alias("lost"))
    copies = narrow.select("host", *_text_key(F.coalesce("text", F.lit("")))).groupBy("host", "k1", "k2").agg(F.count("*").alias("copies"))
    lost = lost.alias("a").join(copies.alias("b"), F.col("a.k1").eqNullSafe(F.col("b.k1")) & F.col("a.k2").eqNullSafe(F.col("b.k2")) & F.col("a.host").eqNullSafe(F.col("b.host"))).select("a.host", "a.k1", "a.k2", F.expr("lost div copies").alias("lost"))
    base = base_rules(narrow.select("doc_id", "host", "text", *_text_key(F.coalesce("text", F.lit("")))), "text").drop("text")
    out = base.alias("d").join(lost.alias("x"), F.col("d.k1").eqNullSafe(F.col("x.k1")) & F.col("d.k2").eqNullSafe(F.col("x.k2")) & F.col("d.host").eqNullSafe(F.col("x.host")), "left").select("d.*", F.coalesce("lost", F.lit(0)).cast("long").alias("removed_words"))
    left = F.col("n_words") - F.col("removed_words")
    depleted = (F.col("removed_words") > 0) & ((left < min_words) | (left < F.col("n_words") * min_left))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "removed_words", (~F.col("base_failed") & ~depleted).alias("kept"))


def without_frequent_lines(docs: DataFrame, marked: DataFrame, host: Column, text_col: str = "text") -> DataFrame:
    """``docs`` with the lines of ``marked`` taken out of the text; for marked tables within the broadcast bound of one array a host."""
    by_host = marked.groupBy("host").agg(F.collect_set("h").alias("__marked"))
    rows = docs.withColumn("__host", host.cast("string"))
    joined = rows.join(by_host.withColumnRenamed("host", "__of"), F.col("__host").eqNullSafe(F.col("__of")), "left")
    lines = F.filter(F.split(F.col(text_col), "\n", -1), lambda x: ~F.array_contains(F.coalesce("__marked", F.array().cast("array<bigint>")), F.xxhash64(normalised(x))))
    return joined.withColumn(text_col, F.array_join(lines, "\n")).drop("__host", "__of", "__marked")


#: The same in DuckDB, for the contract's query (host: the source).
LINE_SQL = r"""
with d as (
  select row_number() over () as rid, doc_id, source as host, coalesce(text, '') as text from documents
), w as (
  select rid, unnest(ws) as word, generate_subscripts(ws, 1) as i from (select rid, regexp_extract_all(text, '[^\x20\x09-\x0D]+') as ws from d)
), win as (
  select rid, i, count(*) over (partition by rid, k) as n from (
    select rid, i, word || ' ' || lead(word, 1) over o || ' ' || lead(word, 2) over o || ' ' || lead(word, 3) over o || ' ' || lead(word, 4) over o as k
    from w window o as (partition by rid order by i)) where k is not null
), rep as (
  select rid, count(distinct i + j)::bigint as n_repeat_words from win, range(5) t(j) where n > 1 group by rid
), ln as (
  select rid, host, text, line, trim(regexp_replace(translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ123456789', 'abcdefghijklmnopqrstuvwxyz000000000'), '[\x20\x09-\x0D]+', ' ', 'g')) as norm,
    len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) as w
  from (select rid, host, text, unnest(string_split(text, chr(10))) as line from d) where regexp_matches(line, '[^\x20\x09-\x0D]')
), dup as (
  select rid, (count(*) - count(distinct line))::bigint as n_dup_lines from ln group by rid
), freq as (
  select c.host, c.norm from (select host, norm, count(distinct text) as docs from ln group by all) c
  join (select host, count(distinct text) as n from d group by host) s on c.host is not distinct from s.host
  where c.docs > 20 and c.docs > s.n * 0.01
), lost as (
  select ln.rid, sum(ln.w)::bigint as lost from ln join freq f on ln.norm = f.norm and ln.host is not distinct from f.host group by ln.rid
), base as (
  select d.rid, d.doc_id, len(regexp_extract_all(d.text, '[^\x20\x09-\x0D]+'))::bigint as n_words, length(regexp_replace(d.text, '[\x20\x09-\x0D]+', '', 'g'))::bigint as word_chars,
    len(regexp_extract_all(d.text, '[#*$%&|<>]'))::bigint as n_symbols, coalesce(dup.n_dup_lines, 0) as n_dup_lines, coalesce(rep.n_repeat_words, 0) as n_repeat_words, coalesce(lost.lost, 0) as removed_words
  from d left join dup using (rid) left join rep using (rid) left join lost using (rid)
), judged as (
  select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from base
)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, removed_words,
  not base_failed and not (removed_words > 0 and (n_words - removed_words < 10 or n_words - removed_words < n_words * 0.3)) as kept
from judged
"""
