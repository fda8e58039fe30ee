"""Line dedup by winnowing over line hashes, in DataFrame operations only.

A *window* is a minimal run of lines that ends at a line and has `min_words` words or more (blank lines
do not count). Of each window the line with the least hash is selected (of equal ones the last): these positions are the document's
*fingerprints*. Neighbouring windows mostly select the same one, so there are far fewer fingerprints than
windows, and two copies of a run of `min_words` words or more contain a window in common and so have a fingerprint in
common, which is the guarantee that winnowing gives.

1. Each document gives one row for each fingerprint: its hash, the windows that selected it, and the hashes of the lines
   around them that can be needed, as many as have `min_words` words on either side.
2. Fingerprints are counted by hash. Those that occur once have no copy and go no further.
3. Positions of the others meet by fingerprint: of each window the first occurrence (by document, then line) is
   found, and every other is matched with it and extended line by line in both directions as far as both agree. The run is deleted from the
   later place. Where a common run is longer than a window's surroundings, the windows further along in it
   are matched themselves, so a run of any length goes.

A fingerprint's windows are reduced to their firsts before the shuffle, so a passage that a third of all
documents share puts no more than one row for each task on one reducer, and both joins
are ones that adaptive execution can split. Lines are compared by 64-bit hashes, a window by its fingerprint and a second
64-bit hash over all its lines; texts themselves are not compared.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored

#: Runs of this many words or more are duplicates when they repeat.
MIN_WORDS = 50


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def _words(line: Column) -> Column:
    return F.size(F.filter(F.split(line, r"[\x20\x09-\x0D]+"), lambda w: w != "")).cast("long")


def line_table(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, digest of the text, lines): lines is an array of (at, h, w) of the non-blank lines in order."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    every = F.transform(_lines(text), lambda x, i: F.struct(i.cast("int").alias("at"), F.xxhash64(x).alias("h"), _words(x).alias("w")))
    return docs.select(F.col(id_col).alias("id"), F.xxhash64(text).alias("digest"), F.filter(every, lambda x: x["w"] > 0).alias("lines"))


def _let(value: Column, use) -> Column:
    """use(value), with the value computed once."""
    return F.transform(F.array(value), use)[0]


#: Lines that mostly have min_words words together; where they do not, as many are looked at as there are words.
NEAR_LINES = 8


def _reach(part, min_words: int) -> Column:
    """How many lines of part(most) it takes to have min_words words; w is how many words these have."""
    start = F.struct(F.lit(0).cast("long").alias("w"), F.lit(0).alias("n"))
    sums = lambda x: F.aggregate(x, start, lambda a, y: F.when(a["w"] >= min_words, a).otherwise(F.struct((a["w"] + y["w"]).alias("w"), (a["n"] + 1).alias("n"))))
    return _let(sums(part(NEAR_LINES)), lambda near: F.when(near["w"] >= min_words, near).otherwise(sums(part(min_words))))


def _before(lines, i: Column, most: int) -> Column:
    """Up to `most` lines before line i, the nearest first."""
    return F.reverse(F.slice(lines, F.greatest(i - most + 1, F.lit(1)), F.least(i, F.lit(most))))


def fingerprints(lines: DataFrame, min_words: int) -> DataFrame:
    """One row for each fingerprint: id, digest, fingerprint, start, windows, around.

    windows: (first, last) of those that selected it, as indexes of non-blank lines from 0. around: (h, w) of the lines from `start` on.
    """
    line = F.col("lines")
    # of each line: how many lines the window that ends there has, 0 if there is none
    length = F.transform(line, lambda x, i: _let(_reach(lambda most: _before(line, i + 1, most), min_words), lambda r: F.when(r["w"] >= min_words, r["n"]).otherwise(0)))
    measured = lines.select("id", "digest", "lines", length.alias("n"))
    least = lambda n, i: F.array_min(F.transform(F.slice(line, i - n + 2, n), lambda x, j: F.struct(x["h"].alias("h"), (n - 1 - j).alias("back"))))
    picked = measured.withColumn("at", F.transform("n", lambda n, i: F.when(n > 0, i - least(n, i)["back"])))
    mine = lambda p: F.transform(F.filter(F.sequence(p, F.least(p + min_words, F.size("n")) - 1), lambda i: F.col("at")[i] == p), lambda i: F.struct((i - F.col("n")[i] + 1).alias("first"), i.alias("last")))

    def row(p: Column) -> Column:
        def of(windows: Column) -> Column:
            low, high = windows[0]["first"], F.element_at(windows, -1)["last"]
            left = _reach(lambda most: _before(line, low, most), min_words)["n"]
            right = _reach(lambda most: F.slice(line, high + 2, most), min_words)["n"]
            return _let(F.struct((low - left).alias("a"), (high + right).alias("b")), lambda r: F.struct(line[p]["h"].alias("fingerprint"), r["a"].alias("start"), windows.alias("windows"), F.slice(line, r["a"] + 1, r["b"] - r["a"] + 1).alias("around")))

        return _let(mine(p), of)

    marks = F.array_distinct(F.filter("at", lambda x: x.isNotNull()))
    return picked.select("id", "digest", F.inline(F.transform(marks, row)))


def windows(found: DataFrame, min_words: int) -> DataFrame:
    """One row for each window of fingerprint rows: key (fingerprint, window digest), its lines, and the hashes around it."""
    hashes = lambda part: F.transform(part, lambda x: x["h"])
    near = lambda part: _let(_reach(part, min_words)["n"], lambda n: hashes(F.slice(part(min_words), F.lit(1), n)))
    around, first, last = F.col("around"), F.col("first") - F.col("start"), F.col("last") - F.col("start")
    inside = F.slice(around, first + 1, last - first + 1)
    rows = found.select("id", "digest", "fingerprint", "start", "around", F.inline("windows"))
    return rows.select(
        "id", "digest", "first", "last", "fingerprint", F.xxhash64(hashes(inside), F.size(inside)).alias("window"),
        near(lambda most: _before(around, first, most)).alias("left"), near(lambda most: F.slice(around, last + 2, most)).alias("right"),
    )


def _agree(a: str, b: str) -> Column:
    """How many leading members two arrays have in common."""
    differs = F.array_position(F.zip_with(a, b, lambda x, y: F.coalesce(x == y, F.lit(False))), False)
    return F.when(differs > 0, differs - 1).otherwise(F.greatest(F.size(a), F.size(b))).cast("int")


def repeated_runs(lines: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """(id, digest, runs): for documents with later copies, the disjoint runs of non-blank lines to delete, as (first, last)."""
    marked = stored(fingerprints(lines, min_words), "lines-fingerprints")
    # what is aggregated is stored before it is joined: adaptive execution splits only what comes straight from a shuffle
    several = stored(marked.groupBy("fingerprint").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("fingerprint"), "lines-repeated")
    found = stored(windows(marked.join(several, "fingerprint", "left_semi"), min_words), "lines-windows")
    place = F.struct("id", "digest", "first", "last", "left", "right")
    firsts = stored(found.groupBy("fingerprint", "window").agg(F.min(place).alias("o"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"), "lines-firsts")
    later = found.join(firsts, ["fingerprint", "window"]).where(~(F.col("id").eqNullSafe(F.col("o.id")) & (F.col("digest") == F.col("o.digest")) & (F.col("first") == F.col("o.first"))))
    later = later.select("id", "digest", (F.col("first") - _agree("left", "o.left")).alias("a"), (F.col("last") + _agree("right", "o.right")).alias("b"))
    per_doc = later.groupBy("id", "digest").agg(F.array_sort(F.collect_set(F.struct("a", "b"))).alias("all"))
    # join runs that touch
    merged = F.aggregate(
        "all",
        F.expr("cast(array() as array<struct<a:int,b:int>>)"),
        lambda acc, x: F.when((F.size(acc) > 0) & (F.element_at(acc, -1)["b"] >= x["a"] - 1), F.concat(F.slice(acc, F.lit(1), F.size(acc) - 1), F.array(F.struct(F.element_at(acc, -1)["a"].alias("a"), F.greatest(F.element_at(acc, -1)["b"], x["b"]).alias("b"))))).otherwise(F.concat(acc, F.array(F.struct(x["a"].alias("a"), x["b"].alias("b"))))),
    )
    return per_doc.select("id", "digest", merged.alias("runs"))


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """All rows and columns of `docs`, the text without later repeated runs, and n_deleted (lines).

    Of the copies of a run the one in the document with the least id stays (then by the text's hash, then
    by line); a null id counts as least. Rows with equal id and text are one document. Null and empty texts
    stay as they are. A text that is deleted whole becomes empty. Further columns pass through; if one is
    called n_deleted it is replaced. An empty table gives an empty result.
    """
    runs = repeated_runs(line_table(docs, id_col, text_col), min_words).select(F.col("id").alias("__id"), F.col("digest").alias("__digest"), "runs").withColumnRenamed("runs", "__runs")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    joined = docs.drop("n_deleted").withColumn("__own", F.xxhash64(text)).join(runs, F.col(id_col).eqNullSafe(F.col("__id")) & (F.col("__own") == F.col("__digest")), "left")
    # number of the line among the non-blank ones, for the lines to keep
    solid = F.filter(F.transform(_lines(text), lambda x, i: F.struct(i.alias("at"), _words(x).alias("w"))), lambda x: x["w"] > 0)
    gone = F.flatten(F.transform("__runs", lambda r: F.transform(F.slice(solid, r["a"] + 1, r["b"] - r["a"] + 1), lambda x: x["at"])))
    kept = F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size(_lines(text)) - 1), gone), lambda i: F.element_at(_lines(text), i + 1)), "\n")
    n_deleted = F.coalesce(F.aggregate("__runs", F.lit(0), lambda n, r: n + r["b"] - r["a"] + 1), F.lit(0))
    names = [c for c in docs.columns if c != "n_deleted"]
    out = [F.when(F.col("__runs").isNull(), F.col(c)).otherwise(kept).alias(c) if c == text_col else F.col(c) for c in names]
    return joined.select(*out, n_deleted.cast("int").alias("n_deleted"))


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


ORACLE_SQL = r"""
WITH doc AS (SELECT doc_id, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
line AS (SELECT doc_id, unnest(ls) AS x, unnest(range(len(ls))) AS pos FROM doc),
worded AS (SELECT *, len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS w FROM line),
solid AS (SELECT doc_id, pos, x, w, row_number() OVER (PARTITION BY doc_id ORDER BY pos) - 1 AS i, sum(w) OVER (PARTITION BY doc_id ORDER BY pos) AS upto FROM worded WHERE w > 0),
win AS (SELECT e.doc_id, e.i AS b, max(s.i) AS a FROM solid e JOIN solid s ON s.doc_id = e.doc_id AND s.i <= e.i AND e.upto - s.upto + s.w >= 50 GROUP BY 1, 2),
txt AS (SELECT v.doc_id, v.a, v.b, string_agg(s.x, chr(10) ORDER BY s.i) AS body FROM win v JOIN solid s ON s.doc_id = v.doc_id AND s.i BETWEEN v.a AND v.b GROUP BY 1, 2, 3),
own AS (SELECT body, min(struct_pack(d := doc_id, a := a, b := b)) AS o FROM txt GROUP BY 1 HAVING count(*) > 1),
hit AS (SELECT t.*, o.d AS od, o.a AS oa, o.b AS ob FROM txt t JOIN own USING (body) WHERE t.doc_id <> o.d OR t.a <> o.a),
ctx AS (SELECT doc_id, i, x, upto, upto - w AS below FROM solid),
lft AS (SELECT h.doc_id, h.a, h.b, h.od, h.oa, h.a - m.i AS k, m.x = n.x AND (f.below - m.upto < 50) AND (g.below - n.upto < 50) AS ok
  FROM hit h JOIN ctx f ON f.doc_id = h.doc_id AND f.i = h.a JOIN ctx g ON g.doc_id = h.od AND g.i = h.oa
  JOIN ctx m ON m.doc_id = h.doc_id AND m.i < h.a JOIN ctx n ON n.doc_id = h.od AND n.i = h.oa - (h.a - m.i)),
lrun AS (SELECT doc_id, a, b, coalesce(min(k) FILTER (NOT ok), max(k) + 1) - 1 AS l FROM lft GROUP BY 1, 2, 3),
rgt AS (SELECT h.doc_id, h.a, h.b, m.i - h.b AS k, m.x = n.x AND (m.below - f.upto < 50) AND (n.below - g.upto < 50) AS ok
  FROM hit h JOIN ctx f ON f.doc_id = h.doc_id AND f.i = h.b JOIN ctx g ON g.doc_id = h.od AND g.i = h.ob
  JOIN ctx m ON m.doc_id = h.doc_id AND m.i > h.b JOIN ctx n ON n.doc_id = h.od AND n.i = h.ob + (m.i - h.b)),
rrun AS (SELECT doc_id, a, b, coalesce(min(k) FILTER (NOT ok), max(k) + 1) - 1 AS r FROM rgt GROUP BY 1, 2, 3),
gone AS (SELECT DISTINCT s.doc_id, s.pos FROM hit h LEFT JOIN lrun USING (doc_id, a, b) LEFT JOIN rrun USING (doc_id, a, b)
  JOIN solid s ON s.doc_id = h.doc_id AND s.i BETWEEN h.a - coalesce(l, 0) AND h.b + coalesce(r, 0)),
kept AS (SELECT l.doc_id, string_agg(x, chr(10) ORDER BY l.pos) AS t FROM line l ANTI JOIN gone g ON g.doc_id = l.doc_id AND g.pos = l.pos GROUP BY 1)
SELECT d.doc_id, CASE WHEN n IS NULL THEN d.text ELSE coalesce(t, '') END AS text, coalesce(n, 0)::INTEGER AS n_deleted
FROM documents d LEFT JOIN (SELECT doc_id, count(*) AS n FROM gone GROUP BY 1) USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
