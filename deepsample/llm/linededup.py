"""Line dedup: overlapping three-line windows, DataFrame functions only.

A document's non-blank lines (split at \\n, trimmed for comparison) are numbered; each run of WINDOW consecutive
ones is a window with a 128-bit key. The first occurrence of a key, by (doc_id, position), stays; every later
occurrence marks its lines, and overlapping or touching marks of a document merge into intervals that are cut
out, together with blank lines between their ends. A document with fewer than WINDOW non-blank lines is untouched.

Defined cases: null text stays null and an empty one empty; rows with a null doc_id are returned untouched;
rows that share a doc_id are told apart by a hash of their text, and equal rows are treated as one document that
stays with all its copies; a document whose lines are all repeats becomes the empty text.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 3


def _windows(docs: DataFrame) -> DataFrame:
    """(id, twin, lo, hi, pos, a, b): raw line range, ordinal and key of each window."""
    lines = F.transform(F.split("__text", "\n"), lambda line, i: F.struct(i.alias("at"), F.trim(F.translate(line, "\t\r\f\u000b", "    ")).alias("line")))
    solid = F.filter(lines, lambda x: x["line"] != "")
    keyed = F.transform(solid, lambda x: F.struct(x["at"].alias("at"), F.xxhash64(x["line"]).alias("a"), F.xxhash64(F.lit(7), x["line"]).alias("b")))
    rows = docs.select("__id", "__twin", keyed.alias("__l")).where(F.size("__l") >= WINDOW)

    def window(pos):
        part = [F.get(F.col("__l"), pos + k) for k in range(WINDOW)]
        return F.struct(part[0]["at"].alias("lo"), part[-1]["at"].alias("hi"), pos.alias("pos"), F.xxhash64(*[p["a"] for p in part]).alias("a"), F.xxhash64(*[p["b"] for p in part]).alias("b"))

    return rows.select("__id", "__twin", F.inline(F.transform(F.sequence(F.lit(0), F.size("__l") - WINDOW), window)))


def cuts(docs: DataFrame) -> DataFrame:
    """(__id, __twin, __cuts): for each document with repeats, its sorted disjoint intervals [lo, hi] of raw lines to cut."""
    w = _windows(docs.where(F.col("__id").isNotNull() & F.col("__text").isNotNull()).select("__id", "__twin", "__text"))
    place = F.struct("__id", "__twin", "pos")
    first = w.groupBy("a", "b").agg(F.min(place).alias("first"), F.max(place).alias("last")).where(F.col("first") != F.col("last"))
    later = w.join(first, ["a", "b"]).where(place != F.col("first")).select("__id", "__twin", "lo", "hi").distinct()
    # Islands of touching intervals: one document's windows, never more than its lines.
    per_doc = "partition by __id, __twin order by lo, hi"
    marked = later.select("*", F.expr(f"case when lo <= max(hi) over ({per_doc} rows between unbounded preceding and 1 preceding) + 1 then 0 else 1 end").alias("new"))
    island = marked.select("*", F.expr(f"sum(new) over ({per_doc} rows unbounded preceding)").alias("island"))
    merged = island.groupBy("__id", "__twin", "island").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    return merged.groupBy("__id", "__twin").agg(F.sort_array(F.collect_list(F.struct("lo", "hi"))).alias("__cuts"))


def _cut_text() -> F.Column:
    """The text without the lines of __cuts: slices between consecutive intervals, linear in the lines."""
    lines = F.split("__text", "\n")
    n = F.size("__cuts")
    gaps = F.transform(
        F.sequence(F.lit(0), n),
        lambda k: F.struct(
            F.when(k == 0, F.lit(0)).otherwise(F.get(F.col("__cuts"), k - 1)["hi"] + 1).alias("begin"),
            F.when(k == n, F.size(lines)).otherwise(F.get(F.col("__cuts"), k)["lo"]).alias("end"),
        ),
    )
    kept = F.flatten(F.transform(F.filter(gaps, lambda g: g["end"] > g["begin"]), lambda g: F.slice(F.col("__lines"), g["begin"] + 1, g["end"] - g["begin"])))
    return F.array_join(kept, "\n")


def dedup(docs: DataFrame) -> DataFrame:
    """docs with text cut (n_chars, if there, follows), plus __n_lines and __n_removed."""
    columns = docs.columns
    base = docs.withColumns({"__id": F.col("doc_id"), "__text": F.col("text").cast("string")}).withColumn("__twin", F.xxhash64("__text"))
    joined = base.join(cuts(base), ["__id", "__twin"], "left").withColumn("__lines", F.when(F.col("__cuts").isNotNull(), F.split("__text", "\n")))
    cut_text = F.when(F.col("__cuts").isNull(), F.col("__text")).otherwise(_cut_text())
    out = joined.withColumn("__new", cut_text)
    removed = F.coalesce(F.aggregate("__cuts", F.lit(0), lambda n, c: n + c["hi"] - c["lo"] + 1), F.lit(0))
    n_lines = F.when(F.col("__text").isNull(), F.lit(0)).otherwise(F.size(F.split("__text", "\n")))
    kept = [F.when(F.col("__cuts").isNull(), F.col("n_chars")).otherwise(F.length("__new").cast("long")).alias(c) if c == "n_chars" else F.col("__new").alias(c) if c == "text" else F.col(c) for c in columns]
    return out.select(*kept, n_lines.alias("__n_lines"), removed.alias("__n_removed"))


def report(docs: DataFrame) -> DataFrame:
    """doc_id, text, n_lines, n_removed of every document."""
    return dedup(docs.select("doc_id", "text")).select("doc_id", "text", F.col("__n_lines").cast("long").alias("n_lines"), F.col("__n_removed").cast("long").alias("n_removed"))


#: DuckDB twin of report() over a view `documents`; windows are compared as texts, not by hashes.
REPORT_SQL = r"""
with l as (
  select doc_id, text, string_split(text, chr(10)) as raw from documents where doc_id is not null and text is not null
), n as (
  select doc_id, md5(text) as twin, i - 1 as no, trim(translate(raw[i], chr(9) || chr(13) || chr(12) || chr(11), '    '), ' ') as line
  from l, lateral (select unnest(range(1, len(raw) + 1)) as i)
), s as (
  select distinct doc_id, twin, no, line from n where line <> ''
), w as (
  select doc_id, twin, no as lo,
         lead(no, 2) over p as hi, row_number() over p as pos,
         line || chr(10) || lead(line) over p || chr(10) || lead(line, 2) over p as win
  from s window p as (partition by doc_id, twin order by no)
), f as (
  select *, row_number() over (partition by win order by doc_id, twin, pos) as occurrence from w where hi is not null
), c as (
  select distinct doc_id, twin, lo, hi from f where occurrence > 1
), gone as (
  select distinct doc_id, twin, x as no from c, lateral (select unnest(range(lo, hi + 1)) as x)
), t as (
  select doc_id, twin, list(no) as gone, count(*) as n from gone group by all
)
select d.doc_id, case when t.n is null then d.text else
         array_to_string(list_transform(list_filter(range(1, len(string_split(d.text, chr(10))) + 1), lambda i: not list_contains(t.gone, i - 1)), lambda i: string_split(d.text, chr(10))[i]), chr(10)) end as text,
       coalesce(len(string_split(d.text, chr(10))), 0) as n_lines, coalesce(t.n, 0) as n_removed
from documents d left join t on t.doc_id = d.doc_id and t.twin = md5(d.text)
"""
