"""Line dedup over a suffix array of line ids, in DataFrame operations only.

The line-id sequence of the corpus is each document's non-blank lines in order, a line's id being a
64-bit hash. Prefix doubling ranks positions by their first h lines: distinct pairs of ranks (of h lines
here, and of the lines after them) are counted, those that occur twice or more are sorted, and their
place in that order is the rank at the doubled depth. Positions whose prefix is unique drop out of every
later round, so a round handles what still repeats, and rounds go on until nothing does. Ordered by rank,
the positions left at depth h are the suffix array restricted to repeats, and equal ranks are its
intervals of longest common prefix of h or more. A position that is not the first of its interval starts
a later copy of h lines; later copies that overlap make one maximal run, and those are deleted.

The least run that counts is `min_lines` long, one line by default: a line that stands between unique
ones goes too.

Defined results: null texts have no lines and stay null; blank lines are never part of a run and always
stay; the first copy is the one of least doc_id (null last), then of least text hash, then of least line;
copies inside one document count; rows equal in doc_id and text are one document; texts of any length are
read whole; an empty table gives an empty result; other columns go along only if named in `carry`, and
without_repeats() keeps them all, whatever their names.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coldstore.runtime import discard, written

MIN_LINES = 1
#: What a blank line may hold.
BLANKS = " \t\r\x0b\x0c"
BROADCAST_BYTES = 32 << 20


def _order():
    return F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "text_key", "ord")


def split_lines(docs: DataFrame, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text_key, the columns to carry, lines (array of all lines), full (indexes of the non-blank ones)."""
    lines = docs.select("doc_id", *carry, F.xxhash64("text").alias("text_key"), F.split("text", "\n").alias("lines"))
    return lines.withColumn("full", F.filter(F.transform("lines", lambda x, i: F.when(F.btrim(x, F.lit(BLANKS)) != "", i)), lambda i: i.isNotNull()))


def rounds(docs: DataFrame, depth: int = MIN_LINES, last: int | None = None) -> Iterator[tuple[int, DataFrame]]:
    """h and the starts (doc_id, text_key, ord, rank, first) of runs of h lines that occur elsewhere too; first tells the first copy.

    h doubles from 1 to `depth`, falling short where `depth` is not a power of two, and then goes on
    doubling until no run repeats, or to `last`.
    """
    ids = docs.select("doc_id", F.xxhash64("text").alias("text_key"), F.transform(F.filter(F.split("text", "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != ""), lambda x: F.xxhash64(x)).alias("ids")).distinct()
    if depth == 1:
        flat = ids.select("doc_id", "text_key", F.posexplode("ids").alias("ord", "a")).withColumn("b", F.lit(0).cast("long"))
        h = 1
    else:
        # the first doubling needs no join: the next line's id is in the same row
        pairs = F.transform(F.slice("ids", 1, F.size("ids") - 1), lambda x, i: F.struct(x.alias("a"), F.get("ids", i + 1).alias("b")))
        flat = ids.where(F.size("ids") > 1).select("doc_id", "text_key", F.posexplode(pairs).alias("ord", "p")).select("doc_id", "text_key", "ord", "p.a", "p.b")
        h = 2
    while True:
        counted = flat.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"), F.min(_order()).alias("low")).where("n > 1")
        ranks = written(counted.orderBy("a", "b").select("a", "b", "low", F.monotonically_increasing_id().alias("rank")), "ranks")
        here = written(flat.join(ranks, ["a", "b"]).select("doc_id", "text_key", "ord", "rank", (_order() == F.col("low")).alias("first")), "positions")
        discard(ranks)
        yield h, here
        if h == last or here.isEmpty():
            return
        step = min(h, depth - h) if h < depth else h
        after = here.select("doc_id", "text_key", (F.col("ord") - step).alias("ord"), F.col("rank").alias("b"))
        left, right = here.withColumnRenamed("rank", "a").drop("first"), after
        flat = left.alias("l").join(right.alias("r"), F.col("l.doc_id").eqNullSafe(F.col("r.doc_id")) & (F.col("l.text_key") == F.col("r.text_key")) & (F.col("l.ord") == F.col("r.ord"))).select("l.doc_id", "l.text_key", "l.ord", "a", "b")
        h += step


def repeated_starts(docs: DataFrame, depth: int = MIN_LINES) -> DataFrame:
    """doc_id, text_key, ord, rank, first: starts of runs of `depth` lines that occur elsewhere too."""
    for _, here in rounds(docs, depth, last=depth):
        pass
    # rounds that end early left nothing to go on with
    return here


def later_runs(docs: DataFrame, min_lines: int = MIN_LINES) -> DataFrame:
    """doc_id, text_key, begin, end: maximal stretches of non-blank lines covered by later copies of `min_lines` lines or more."""
    later = [here.where("not first").select("doc_id", "text_key", "ord", (F.col("ord") + h).alias("to")) for h, here in rounds(docs, min_lines) if h >= min_lines or here.isEmpty()]
    far = functools.reduce(DataFrame.unionByName, later).groupBy("doc_id", "text_key", "ord").agg(F.max("to").alias("to"))
    w = Window.partitionBy("doc_id", "text_key").orderBy("ord")
    so_far = F.max("to").over(w.rowsBetween(Window.unboundedPreceding, -1))
    marked = far.withColumn("new", (so_far.isNull() | (F.col("ord") > so_far)).cast("int"))
    return marked.withColumn("run", F.sum("new").over(w)).groupBy("doc_id", "text_key", "run").agg(F.min("ord").alias("begin"), F.max("to").alias("end")).drop("run")


def suffix_array(docs: DataFrame, depth: int = MIN_LINES) -> DataFrame:
    """The repeated suffixes in order: rank, doc_id, ord, first. Equal ranks share `depth` lines or more."""
    return repeated_starts(docs, depth).select("rank", "doc_id", "ord", "first").orderBy("rank", "doc_id", "ord")


def line_dedup(docs: DataFrame, min_lines: int = MIN_LINES, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text_key, n_lines (non-blank), n_removed, removed (line indexes), kept (text) for every row."""
    gone = written(later_runs(docs, min_lines).groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("begin", "end")).alias("runs")), "runs")
    size = gone.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("runs")), F.lit(0)).alias("s")).first()
    gone = gone.select(F.col("doc_id").alias("d"), F.col("text_key").alias("k"), "runs")
    gone = F.broadcast(gone) if 48 * size["n"] + 8 * size["s"] <= BROADCAST_BYTES else gone
    rows = split_lines(docs, carry)
    joined = rows.join(gone, rows.doc_id.eqNullSafe(F.col("d")) & (F.col("text_key") == F.col("k")), "left")
    lost = F.flatten(F.transform("runs", lambda r: F.slice("full", r["begin"] + 1, r["end"] - r["begin"])))
    cut = joined.select("doc_id", *carry, "text_key", "lines", F.coalesce(F.size("full"), F.lit(0)).alias("n_full"), F.coalesce(lost, F.array().cast("array<int>")).alias("removed"))
    keep = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "removed")
    # of a document without repeats the lines go back as they are
    kept = F.when(F.size("removed") == 0, F.array_join("lines", "\n")).otherwise(F.array_join(F.transform(keep, lambda i: F.get("lines", i)), "\n"))
    return cut.select("doc_id", *carry, "text_key", F.when(F.col("lines").isNull(), 0).otherwise(F.col("n_full")).cast("long").alias("n_lines"), F.size("removed").cast("long").alias("n_removed"), "removed", kept.alias("kept"))


def without_repeats(docs: DataFrame, min_lines: int = MIN_LINES) -> DataFrame:
    """docs with later copies of lines cut from text (and n_chars, if there is one, counted again); documents left without a line go."""
    # rows travel in one struct, so no column can clash
    packed = docs.select("doc_id", "text", F.struct(*(c for c in docs.columns if c != "text")).alias("row"))
    cut = line_dedup(packed, min_lines, ("row",)).where("n_removed = 0 OR n_removed < n_lines")
    fresh = {"text": F.col("kept"), "n_chars": F.when(F.col("n_removed") > 0, F.length("kept").cast("long")).otherwise(F.col("row.n_chars")) if "n_chars" in docs.columns else None}
    return cut.select(*((fresh[f.name].cast(f.dataType) if f.name in fresh else F.col("row").getField(f.name)).alias(f.name) for f in docs.schema))


def op2_line_dedup(spark, sf_dir: str) -> DataFrame:
    """Every document without later copies of lines; see the module for nulls, blank lines, ties and empty tables."""
    out = line_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("kept", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


OP2_SQL = f"""
WITH l AS (
  SELECT doc_id, generate_subscripts(string_split(text, chr(10)), 1) AS i, unnest(string_split(text, chr(10))) AS line FROM documents),
f AS (
  SELECT doc_id, i, line, row_number() OVER (PARTITION BY doc_id ORDER BY i) AS o FROM l
  WHERE trim(line, ' ' || chr(9) || chr(13) || chr(11) || chr(12)) <> ''),
w AS (SELECT a.doc_id, a.o, a.line AS x, b.line AS y FROM f a JOIN f b ON a.doc_id = b.doc_id AND b.o = a.o + {MIN_LINES - 1}),
later AS (SELECT doc_id, o FROM (SELECT doc_id, o, row_number() OVER (PARTITION BY x, y ORDER BY doc_id, o) AS r FROM w) WHERE r > 1),
gone AS (SELECT DISTINCT f.doc_id, f.i FROM f JOIN later g ON f.doc_id = g.doc_id AND f.o BETWEEN g.o AND g.o + {MIN_LINES - 1}),
kept AS (SELECT l.doc_id, string_agg(l.line, chr(10) ORDER BY l.i) AS t FROM l ANTI JOIN gone ON l.doc_id = gone.doc_id AND l.i = gone.i GROUP BY 1)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_lines, CAST(coalesce(g.n, 0) AS BIGINT) AS n_removed, sha256(coalesce(k.t, '')) AS kept_sha256
FROM documents d
LEFT JOIN (SELECT doc_id, count(*) AS n FROM f GROUP BY 1) n ON n.doc_id = d.doc_id
LEFT JOIN (SELECT doc_id, count(*) AS n FROM gone GROUP BY 1) g ON g.doc_id = d.doc_id
LEFT JOIN kept k ON k.doc_id = d.doc_id
"""
