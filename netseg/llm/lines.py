"""Line dedup: winnowing over line hashes.

A run of lines with ``min_words`` words, or of ``min_lines`` lines, that also
starts earlier in the corpus (smaller doc_id, or earlier in the same text) is
deleted; the first occurrence stays.  Runs of blank lines alone never count.

1. Windows.  A window is a shortest run that is long enough, from its first
   line on or up to its last.  The line with the smallest hash of a window (the
   leftmost of equals) is its fingerprint, so equal runs have equal fingerprints at equal
   places, and every run that is long enough holds one.
2. Positions.  Only fingerprints whose hash occurs at several positions go on.
3. Extension.  Around each such position the match grows line by line, both
   ways, to the borders of each window with this fingerprint; of all positions
   with the same fingerprint and the same lines around it the first stays and
   the others are later runs.  Hashes are summed before the shuffle and never expanded into
   pairs: each position meets only the first one.
4. Longer runs are unions of windows: a line of a long enough run lies in a
   shortest one that starts or ends with it, or, in the middle of three, in the
   one from the first.  Overlapping matches are merged, so a run goes as a
   whole, to the first line that differs on either side.

Two lines are equal if their 64-bit hashes are, for the lines around the
fingerprint those of all of them together.

Native: DataFrame expressions only.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import Scratch


@dataclass(frozen=True)
class LineDedup:
    min_words: int = 50
    min_lines: int = 3


def _words(line: Column) -> Column:
    return F.when(F.trim(line) == "", 0).otherwise(F.length(line) - F.length(F.replace(line, F.lit(" "), F.lit(""))) + 1)


def _windows_of(p: Column, opts: LineDedup) -> Column:
    """The windows of which line ``p`` is the fingerprint: before and after (lines around it) and the hash of these lines."""
    h, w, size = F.col("h"), F.col("w"), F.size("h")

    def line(x: Column, i: int) -> Column:
        return F.get(x, p + i)

    def words(first: int, last: int) -> Column:
        return sum((line(w, i) for i in range(first, last + 1)), F.lit(0))

    def enough(first: int, last: int) -> Column:
        return F.lit(last - first + 1 >= opts.min_lines) | ((words(first, last) >= opts.min_words) if last >= first else F.lit(False))

    out = []
    for n in range(1, opts.min_lines + 1):
        for before in range(n):
            first, last = -before, n - 1 - before
            shortest = enough(first, last) & (~enough(first, last - 1) | ~enough(first + 1, last))
            inside = (p + first >= 0) & (p + last < size) & (words(first, last) > 0)
            smallest = F.lit(True)
            for i in range(first, last + 1):
                if i:
                    smallest = smallest & ((line(h, 0) < line(h, i)) if i < 0 else (line(h, 0) <= line(h, i)))
            around = F.xxhash64(F.lit(before), F.lit(n), *[line(h, i) for i in range(first, last + 1) if i])
            out.append(F.when(inside & shortest & smallest, F.struct(F.lit(before).alias("before"), F.lit(last).alias("after"), around.alias("around"))))
    return F.array_compact(F.array(*out))


def fingerprints(rows: DataFrame, opts: LineDedup) -> DataFrame:
    """(d, x, p, value, windows): the lines of each text that are the smallest of a window."""
    text = rows.where("text is not null").select("d", "x", F.split("text", "\n").alias("lines"))
    text = text.select("d", "x", F.transform("lines", lambda s: F.xxhash64(s)).alias("h"), F.transform("lines", _words).alias("w"))
    marks = F.transform(F.sequence(F.lit(0), F.size("h") - 1), lambda p: F.struct(p.alias("p"), F.get("h", p).alias("value"), _windows_of(p, opts).alias("windows")))
    marks = text.select("d", "x", F.explode(F.filter(marks, lambda m: F.size(m["windows"]) > 0)).alias("mark"))
    return marks.select("d", "x", "mark.p", "mark.value", "mark.windows")


def repeated_lines(rows: DataFrame, opts: LineDedup) -> DataFrame:
    """(d, x, gone): for each text with repeated runs, the line numbers (from 0) to delete."""
    found = Scratch(rows.sparkSession, "line-dedup").write(fingerprints(rows, opts), "fingerprints")
    often = found.groupBy("value").agg(F.count(F.lit(1)).alias("times")).where("times > 1").select("value")
    grown = found.join(often, "value").select("d", "x", "p", "value", F.inline("windows"))
    first = grown.groupBy("value", "before", "around").agg(F.min(F.struct("d", "x", "p")).alias("first"), F.count(F.lit(1)).alias("times")).where("times > 1")
    later = grown.join(first, ["value", "before", "around"]).where(F.struct("d", "x", "p") > F.col("first"))
    return later.groupBy("d", "x").agg(F.array_distinct(F.flatten(F.collect_list(F.sequence(F.col("p") - F.col("before"), F.col("p") + F.col("after"))))).alias("gone"))


def deduplicated(docs: DataFrame, opts: LineDedup = LineDedup()) -> DataFrame:
    """The columns of ``docs`` with the text cut, then n_lines and n_removed.

    A null doc_id comes last; texts of one doc_id are ordered by their hash.
    Rows that repeat both doc_id and text are one text and get the same result;
    a null text stays null with no lines; an empty text is one blank line.
    Columns of ``docs`` named n_lines or n_removed are replaced, all others are
    passed through, whatever their names.
    """
    names = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    order = F.coalesce(F.col("doc_id").cast("long"), F.lit(2**63 - 1))
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), F.col("text"), order.alias("d"), F.xxhash64("text").alias("x"))
    marked = rows.join(repeated_lines(rows, opts), ["d", "x"], "left").withColumn("lines", F.split("text", "\n"))
    n_lines = F.when(F.col("text").isNull(), 0).otherwise(F.size("lines")).cast("long")
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("gone")), lambda i: F.get("lines", i))
    text = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.array_join(kept, "\n"))
    columns = [text.alias("text") if c == "text" else F.col(f"row.`{c}`") for c in names]
    return marked.select(*columns, n_lines.alias("n_lines"), F.when(F.col("gone").isNull(), 0).otherwise(F.size("gone")).cast("long").alias("n_removed"))


def digest(cut: DataFrame) -> DataFrame:
    return cut.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


ORACLE = r"""
WITH t AS (SELECT DISTINCT doc_id, text FROM documents),
l AS (SELECT doc_id, string_split(text, chr(10)) AS lines FROM t),
e AS (SELECT doc_id, lines, unnest(range(len(lines))) AS pos FROM l),
w AS (SELECT *, list_transform(lines[pos + 1:pos + 2], lambda x: CASE WHEN trim(x) = '' THEN 0 ELSE length(x) - length(replace(x, ' ', '')) + 1 END) AS c FROM e),
a AS (SELECT doc_id, pos, n, lines[pos + 1:pos + n] AS v FROM w, (VALUES (1), (2), (3)) s(n) WHERE pos + n <= len(lines) AND (n = 3 OR (n = 1 AND c[1] >= 50) OR (n = 2 AND c[1] + c[2] >= 50))),
f AS (SELECT *, row_number() OVER (PARTITION BY n, v ORDER BY doc_id, pos) AS r FROM a WHERE len(list_filter(v, lambda x: trim(x) <> '')) > 0),
g AS (SELECT DISTINCT doc_id, unnest(range(pos, pos + n)) AS pos FROM f WHERE r > 1),
k AS (SELECT e.doc_id, count(*) AS n_lines, count(g.pos) AS n_removed, coalesce(string_agg(CASE WHEN g.pos IS NULL THEN lines[e.pos + 1] END, chr(10) ORDER BY e.pos), '') AS kept
      FROM e LEFT JOIN g ON e.doc_id = g.doc_id AND e.pos = g.pos GROUP BY e.doc_id)
SELECT doc_id, n_lines, n_removed, sha256(kept) AS kept_sha256 FROM k
"""
