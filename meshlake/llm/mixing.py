"""Mixing sources to target weights: whole copies for certain, then Pareto order sampling of the fractions.

Each document of a source with target T is expected min(cap, level * v) times, where v is its priority and the level is such that the expected words of the source add up to
T.  The integer part is taken for certain; the fraction p is an inclusion probability.  Documents are ranked by their Pareto odds ``(u / (1 - u)) / (p / (1 - p))`` with a
random u that depends on the row's id, text and the seed alone, and are taken in that order up to the words that the source still needs: a sample of fixed size in words.

Nothing is sorted globally: the odds are dealt into buckets of about ``bucket_docs`` documents, prefix sums over bucket totals find the
one bucket of each source in which the sample ends, and only that bucket is put in order: documents are taken while they fit, and at last
the one left whose size comes nearest to what is missing.
"""

from __future__ import annotations

from collections.abc import Callable
from math import lcm

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .text import written

WORDS = r"[^\x20\x09-\x0D]+"
BUCKET_DOCS = 1024


def _exact(c: Column) -> Column:
    return c.cast("decimal(38,0)")


def source_targets(sized: DataFrame, weights=(3, 1, 2), share=(3, 2), cap: int = 2) -> DataFrame:
    """(source, source_size, docs, target): weights go round the sources in code-point order, null last.

    The sources share ``share`` (a fraction) of all sizes by weight; no target exceeds ``cap`` times its source's size, and what it leaves is
    shared anew by weight until none does.  That fixed point is found in one pass over the sources in the order of cap / weight; the
    windows hold one row a source, however many documents there are.
    """
    up, down = share
    unit = lcm(*weights)
    by = W.orderBy(F.col("source").asc_nulls_last())
    s = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("docs"))
    s = s.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(by) - 1) % len(weights) + 1).cast("int")).cast("long"))
    s = s.withColumn("c", F.col("source_size") * cap).withColumn("slope", F.expr(f"c * {unit} div w"))
    before = W.orderBy("slope", F.col("source").asc_nulls_last()).rowsBetween(W.unboundedPreceding, -1)
    every = W.partitionBy(F.lit(0))
    s = s.withColumn("cb", F.coalesce(F.sum("c").over(before), F.lit(0))).withColumn("wb", F.coalesce(F.sum("w").over(before), F.lit(0)))
    s = s.withColumn("total", F.sum("source_size").over(every)).withColumn("ws", F.sum("w").over(every))
    s = s.withColumn("full", _exact(F.col("total") * up - F.col("cb") * down) * _exact(F.col("w")) >= _exact(F.col("c") * down) * _exact(F.col("ws") - F.col("wb")))
    s = s.withColumn("cf", F.sum(F.when(F.col("full"), F.col("c")).otherwise(0)).over(every)).withColumn("wf", F.sum(F.when(F.col("full"), F.col("w")).otherwise(0)).over(every))
    rest = (F.col("w") * (F.col("total") * up - F.col("cf") * down)).cast("double") / ((F.col("ws") - F.col("wf")) * down).cast("double")
    return s.select("source", "source_size", "docs", F.when(F.col("full"), F.col("c").cast("double")).otherwise(rest).alias("target"))


def uniform(key: Column, seed: int) -> Column:
    """A number strictly between 0 and 1 from 52 bits of the MD5 of key and seed; the same in any engine."""
    return (F.conv(F.substring(F.md5(F.concat(key, F.lit(f":{seed}"))), 1, 13), 16, 10).cast("double") + 0.5) / float(1 << 52)


def size_class(size: Column) -> Column:
    """1, 2 or 3: documents of under 100, under 1,000 and more words; a priority that prefers long documents."""
    return F.when(size < 100, 1).when(size < 1000, 2).otherwise(3)


def levels(sized: DataFrame, targets: DataFrame, cap: int = 2) -> DataFrame:
    """(source, v, expected): how often a document of priority v is expected, min(cap, level * v), so that the source's words add up to its target.

    One row a source and priority; the highest priorities meet the cap first, so that fixed point is found in one pass.
    """
    s = sized.groupBy("source", "v").agg(F.sum("size").alias("words")).alias("d").join(targets.alias("t"), F.col("d.source").eqNullSafe(F.col("t.source"))).select("d.*", "target")
    down = W.partitionBy("source").orderBy(F.col("v").desc())
    s = s.withColumn("above", F.coalesce(F.sum("words").over(down.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).withColumn("rest", F.sum(F.col("v") * F.col("words")).over(down.rowsBetween(0, W.unboundedFollowing)))
    s = s.withColumn("full", (F.col("target") - F.col("above") * cap) * F.col("v") >= F.col("rest") * cap)
    every = W.partitionBy("source")
    s = s.withColumn("cf", F.sum(F.when(F.col("full"), F.col("words")).otherwise(0)).over(every)).withColumn("wf", F.sum(F.when(~F.col("full"), F.col("v") * F.col("words")).otherwise(0)).over(every))
    level = (F.col("target") - F.col("cf") * cap) / F.nullif("wf", F.lit(0))
    return s.select("source", "v", F.when(F.col("full"), F.lit(float(cap))).otherwise(F.least(F.lit(float(cap)), F.greatest(F.lit(0.0), F.coalesce(level * F.col("v"), F.lit(0.0))))).alias("expected"))


def mix_sources(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=(3, 1, 2), share=(3, 2), cap: int = 2, seed: int = 1, bucket_docs: int = BUCKET_DOCS, priority: Callable[[Column], Column] = size_class) -> DataFrame:
    """(doc_id, source, text_md5, size, source_size, target, copies, taken) for every row.

    size is the number of words (a null or empty text: 0, taken 0 times its copies = 0); copies is how often the mix takes the document, at
    most ``cap``; taken = size * copies.  A null source is a source of its own.  Null and equal ids are told apart by their texts, and rows equal in id, source and text by a
    count, so no two rows share a random number; which of several equal rows is taken more often is not told.  ``priority`` maps the size to a positive whole number, of
    few different values, and makes the inclusion probabilities within a source unequal.  Extra columns are ignored; an empty table gives an empty result.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    sized = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), F.regexp_count(text, F.lit(WORDS)).cast("long").alias("size"), F.md5(text).alias("text_md5"))
    sized = sized.withColumn("v", priority(F.col("size")).cast("long"))
    # Equal rows, counted and told apart; none of them goes astray, since the result holds nothing but what they share.
    each = F.explode(F.expr("sequence(1L, n)"))
    sized = written(sized.groupBy("doc_id", "source", "size", "text_md5", "v").agg(F.count("*").alias("n")).withColumn("nth", each).drop("n"), "sizes")
    targets = written(source_targets(sized, weights, share, cap), "targets")
    expected = written(levels(sized, targets, cap), "levels")
    t, e = F.broadcast(targets.alias("t")), F.broadcast(expected.alias("e"))  # one row a source, and a source and priority
    rows = sized.alias("d").join(t, F.col("d.source").eqNullSafe(F.col("t.source"))).join(e, F.col("d.source").eqNullSafe(F.col("e.source")) & (F.col("d.v") == F.col("e.v"))).select("d.*", "source_size", "docs", "target", "expected")
    rows = rows.withColumn("whole", F.floor("expected")).withColumn("p", F.col("expected") - F.col("whole"))
    u = uniform(F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), "text_md5", "nth"), seed)
    rows = rows.withColumn("u", u).withColumn("odds", F.when(F.col("p") > 0, F.col("u") / (1 - F.col("u")) / (F.col("p") / (1 - F.col("p")))))
    # Buckets in the order of the odds; the sample ends near odds of 1, where a bucket holds bucket_docs documents at most on average.
    rows = rows.withColumn("bucket", F.floor(F.ceil(F.col("docs") / bucket_docs) * (F.col("odds") / (1 + F.col("odds")))))

    sums = rows.groupBy("source", "bucket").agg(F.sum("size").alias("words"), F.sum(F.col("whole") * F.col("size")).alias("sure"), F.first("target").alias("target"))
    by = W.partitionBy("source")
    sums = sums.withColumn("need", F.col("target") - F.sum("sure").over(by)).where("bucket is not null")
    sums = sums.withColumn("before", F.coalesce(F.sum("words").over(by.orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    ends = written(sums.where("before <= need and before + words > need").select("source", F.col("bucket").alias("last"), (F.col("need") - F.col("before")).alias("gap")), "ends")

    e = F.broadcast(ends.alias("e"))  # one row a source at most
    placed = rows.alias("d").join(e, F.col("d.source").eqNullSafe(F.col("e.source")), "left").select("d.*", "last", "gap")
    at_end = F.coalesce(F.col("bucket") == F.col("last"), F.lit(False))
    # No last bucket: the fractions are needed whole (or there are none).
    clear = placed.where(~at_end).withColumn("extra", F.coalesce((F.col("last").isNull() | (F.col("bucket") < F.col("last"))).cast("int"), F.lit(0)) * F.col("odds").isNotNull().cast("int"))
    order = W.partitionBy("source").orderBy("odds", "doc_id", "text_md5", "nth")
    walked = placed.where(at_end).withColumn("upto", F.sum("size").over(order.rowsBetween(W.unboundedPreceding, 0))).withColumn("extra", (F.col("upto") <= F.col("gap")).cast("int"))
    missing = F.col("gap") - F.max(F.when(F.col("extra") == 1, F.col("upto")).otherwise(0)).over(W.partitionBy("source"))
    # What is still missing then: the document left whose size comes nearest to it, if taking it brings the source nearer to its target.
    walked = walked.withColumn("missing", missing).withColumn("far", F.when((F.col("extra") == 0) & (F.col("size") > 0) & (F.col("size") < F.col("missing") * 2), F.abs(F.col("size") - F.col("missing"))))
    nearest = F.row_number().over(W.partitionBy("source").orderBy(F.col("far").asc_nulls_last(), "odds", "doc_id", "text_md5", "nth"))
    walked = walked.withColumn("rank", nearest).withColumn("extra", F.when((F.col("rank") == 1) & F.col("far").isNotNull(), 1).otherwise(F.col("extra")))
    columns = ["doc_id", "source", "text_md5", "size", "source_size", "target", "whole", "extra"]
    out = clear.select(*columns).unionByName(walked.select(*columns))
    copies = (F.col("whole") + F.col("extra")).cast("long")
    return out.select("doc_id", "source", "text_md5", "size", "source_size", "target", copies.alias("copies"), (F.col("size") * copies).alias("taken"))


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", broadcast_rows: int = 500_000, **settings) -> DataFrame:
    """``docs`` as the mix takes them: each row as often as mix_sources() says, left out where that is 0.  Of rows equal in id, source and text the first ones (by the other
    columns) are taken once more than the rest."""
    taken = mix_sources(docs, id_col, text_col, source_col, **settings).groupBy(F.col("doc_id").alias("__id"), F.col("source").alias("__source"), F.col("text_md5").alias("__md5"))
    taken = written(taken.agg(F.sum("copies").alias("__copies"), F.count("*").alias("__n")).where("__copies > 0"), "copies")
    rows = docs.withColumn("__text", F.md5(F.coalesce(F.col(text_col).cast("string"), F.lit(""))))
    same = lambda t: F.col(id_col).cast("long").eqNullSafe(t["__id"]) & F.col(source_col).cast("string").eqNullSafe(t["__source"]) & (F.col("__text") == t["__md5"])
    one, more = taken.where("__n = 1"), taken.where("__n > 1")
    small = lambda df: F.broadcast(df) if df.count() <= broadcast_rows else df
    one = small(one)
    out = rows.join(one, same(one)).withColumn("__times", F.col("__copies"))
    if not more.isEmpty():
        more = small(more)
        by = W.partitionBy(id_col, source_col, "__text").orderBy(*[c for c in docs.columns if c not in (id_col, source_col, text_col)])
        again = rows.join(more, same(more)).withColumn("__nth", F.row_number().over(by))
        times = F.expr("__copies div __n") + (F.col("__nth") <= F.col("__copies") % F.col("__n")).cast("long")
        out = out.unionByName(again.withColumn("__times", times).where("__times > 0").drop("__nth"))
    return out.withColumn("__copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("__times")))).select(*docs.columns)


#: The same in DuckDB, for the contract's parameters.
MIX_SQL = r"""
with sized as (
  select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::bigint as size, md5(coalesce(text, '')) as h from documents
), numbered as (
  select *, case when size < 100 then 1 when size < 1000 then 2 else 3 end::bigint as v, row_number() over (partition by doc_id, source, h) as nth from sized
), s0 as (
  select source, sum(size)::bigint as source_size, count(*) as docs from sized group by source
), s1 as (
  select *, [3, 1, 2][((row_number() over (order by source nulls last) - 1) % 3 + 1)::int]::bigint as w, 2 * source_size as c from s0
), s2 as (
  select *, coalesce(sum(c) over o, 0) as cb, coalesce(sum(w) over o, 0) as wb, sum(source_size) over () as total, sum(w) over () as ws
  from s1 window o as (order by c * 6 // w, source nulls last rows between unbounded preceding and 1 preceding)
), s3 as (
  select *, (total * 3 - cb * 2) * w >= c * 2 * (ws - wb) as filled from s2
), s4 as (
  select *, sum(case when filled then c else 0 end) over () as cf, sum(case when filled then w else 0 end) over () as wf from s3
), targets as (
  select source, source_size, docs, case when filled then c::double else (w * (total * 3 - cf * 2))::double / ((ws - wf) * 2)::double end as target from s4
), l0 as (
  select d.source, d.v, t.target, sum(d.size)::bigint as words from numbered d join targets t on d.source is not distinct from t.source group by all
), l1 as (
  select *, coalesce(sum(words) over (partition by source order by v desc rows between unbounded preceding and 1 preceding), 0)::bigint as above,
    (sum(v * words) over (partition by source order by v desc rows between current row and unbounded following))::bigint as rest from l0
), l2 as (
  select *, (target - above * 2) * v >= rest * 2 as full_ from l1
), l3 as (
  select *, (sum(case when full_ then words else 0 end) over (partition by source))::bigint as cf, (sum(case when full_ then 0 else v * words end) over (partition by source))::bigint as wf from l2
), steps as (
  select source, v, case when full_ then 2.0::double else least(2.0::double, greatest(0.0::double, coalesce((target - cf * 2) / nullif(wf, 0)::double * v, 0.0::double))) end as expected from l3
), r1 as (
  select d.*, t.source_size, t.docs, t.target, floor(s.expected)::bigint as whole, s.expected - floor(s.expected) as p,
    (('0x' || substr(md5(coalesce(d.doc_id::varchar, '') || ':' || d.h || ':' || d.nth || ':1'), 1, 13))::bigint::double + 0.5) / 4503599627370496.0 as u
  from numbered d join targets t on d.source is not distinct from t.source join steps s on d.source is not distinct from s.source and d.v = s.v
), r2 as (
  select *, case when p > 0 then u / (1 - u) / (p / (1 - p)) end as odds from r1
), r3 as (
  select *, floor(ceil(docs / 1024) * (odds / (1 + odds)))::bigint as bucket from r2
), b0 as (
  select source, bucket, sum(size)::bigint as words, sum(whole * size)::bigint as sure, any_value(target) as target from r3 group by all
), b1 as (
  select *, target - sum(sure) over (partition by source) as need from b0
), b2 as (
  select *, coalesce(sum(words) over (partition by source order by bucket rows between unbounded preceding and 1 preceding), 0)::bigint as prior from b1 where bucket is not null
), ends as (
  select source, bucket as last, need - prior as gap from b2 where prior <= need and prior + words > need
), p0 as (
  select r3.*, ends.last, ends.gap from r3 left join ends on r3.source is not distinct from ends.source
), w0 as (
  select *, (sum(size) over (partition by source order by odds, doc_id, h, nth rows unbounded preceding))::bigint as upto from p0 where bucket = last
), w1 as (
  select *, (upto <= gap)::int as fits from w0
), w2 as (
  select *, gap - max(case when fits = 1 then upto else 0 end) over (partition by source) as missing from w1
), w3 as (
  select *, case when fits = 0 and size > 0 and size < missing * 2 then abs(size - missing) end as far from w2
), walked as (
  select *, case when far is not null and row_number() over (partition by source order by far nulls last, odds, doc_id, h, nth) = 1 then 1 else fits end as extra from w3
), joined as (
  select doc_id, size, source_size, target, whole, case when odds is not null and (last is null or bucket < last) then 1 else 0 end as extra from p0 where bucket is distinct from last or bucket is null
  union all
  select doc_id, size, source_size, target, whole, extra from walked
)
select doc_id, size, source_size, target, (size * (whole + extra))::bigint as taken from joined
"""
