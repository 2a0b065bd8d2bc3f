"""Mixing sources to target weights by min-cost flow over membership patterns.

Documents that belong to the same set of sources form a pattern. A pattern offers its words once at
no cost and again at a cost that grows with each repetition (convex), so a cheapest flow that meets
the sources' quotas takes every word a first time before any a second time. The flow runs on
(patterns x sources), never on documents; documents are then chosen in a seeded order until the words
routed through their pattern are used up.

Sources that do not overlap are patterns of one source each and go through the same flow.

Defined results: null texts have size 0; a null source is a source of its own, ordered last; documents
in no source are not taken; rows that repeat a document are documents of their own, ordered among each
other by doc_id and then by row content; an empty table gives an empty result; extra columns are ignored,
and mixed_documents() carries them whatever their names; texts of any length count whole.
Within a pattern each document is taken floor(T/S) times (T words routed, S words held), documents first
in the seeded order once more while they fit, and last the one whose size is nearest to what is left.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from coldstore.runtime import written

WEIGHTS = (5.0, 2.0, 1.0)
BUDGET = 1.5
MAX_REPEATS = 2
#: Slices of the seeded order that are summed before any document is ranked.
SLICES = 4096


def word_count(text: Column) -> Column:
    """Words of [^\\x20\\x09-\\x0D]+ ; the count is that of word starts."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def fill_targets(sizes: list[int], weights: list[float], budget: float = BUDGET, most: float = MAX_REPEATS) -> list[float]:
    """Shares of budget * sum(sizes) by weight; a share stops at most * size and its excess goes to the others by weight."""
    total = budget * sum(sizes)
    out, open_, rest = [0.0] * len(sizes), [i for i in range(len(sizes))], float(total)
    while open_:
        weight = sum(weights[i] for i in open_)
        over = [i for i in open_ if rest * weights[i] / weight > most * sizes[i]]
        if not over:
            for i in open_:
                out[i] = rest * weights[i] / weight
            break
        for i in over:
            out[i] = float(most * sizes[i])
        rest -= sum(out[i] for i in over)
        open_ = [i for i in open_ if i not in set(over)]
    return out


def cheapest_flow(patterns: list[tuple[tuple[int, ...], int]], quotas: list[int], most: int = MAX_REPEATS) -> list[list[int]]:
    """Words that each pattern sends to each source: successive shortest paths with node potentials.

    Nodes: origin, patterns, sources, sink. Pattern p has `most` arcs from the origin, each of its size,
    at costs 0, 1, 2, ... ; arcs to its sources cost nothing; source s has an arc of its quota to the sink.
    """
    n_p, n_s = len(patterns), len(quotas)
    origin, sink = n_p + n_s, n_p + n_s + 1
    to, cap, cost, out = [], [], [], [[] for _ in range(n_p + n_s + 2)]

    def arc(u: int, v: int, c: int, w: int) -> int:
        for a, b, k, x in ((u, v, c, w), (v, u, 0, -w)):
            out[a].append(len(to))
            to.append(b), cap.append(k), cost.append(x)
        return len(to) - 2

    routes = []
    for p, (members, size) in enumerate(patterns):
        for r in range(most):
            arc(origin, p, size, r * r + r)
        routes.append([(s, arc(p, n_p + s, most * size, 0)) for s in members])
    for s, q in enumerate(quotas):
        arc(n_p + s, sink, q, 0)
    height = [0] * (n_p + n_s + 2)
    while True:
        far, via, heap = {origin: 0}, {}, [(0, origin)]
        while heap:
            d, u = heapq.heappop(heap)
            if d > far[u]:
                continue
            for a in out[u]:
                if cap[a] and (w := d + cost[a] + height[u] - height[to[a]]) < far.get(to[a], 1 << 62):
                    far[to[a]], via[to[a]] = w, a
                    heapq.heappush(heap, (w, to[a]))
        if sink not in far:
            break
        for v in range(len(height)):
            height[v] += min(far.get(v, far[sink]), far[sink])
        push, v = 1 << 62, sink
        while v != origin:
            push, v = min(push, cap[via[v]]), to[via[v] ^ 1]
        v = sink
        while v != origin:
            cap[via[v]] -= push
            cap[via[v] ^ 1] += push
            v = to[via[v] ^ 1]
    sent = [[0] * n_s for _ in patterns]
    for p, arcs in enumerate(routes):
        for s, a in arcs:
            sent[p][s] = cap[a ^ 1]
    return sent


def seeded_order(seed: int) -> Column:
    """The place of a row in the seeded order: a hash of its doc_id and text."""
    return F.xxhash64(F.lit(seed), F.col("doc_id"), F.col("text"))


def slice_of(order: Column) -> Column:
    return F.pmod(F.shiftrightunsigned(order, 40), F.lit(SLICES)).cast("int")


def sized(docs: DataFrame, membership: Column | None, size: Column | None, seed: int) -> DataFrame:
    """doc_id, pattern, size, o (seeded order) and s (its slice) of every document, written."""
    member = F.array("source") if membership is None else membership
    base = docs.select("doc_id", member.alias("pattern"), (word_count(F.col("text")) if size is None else size).alias("size"), seeded_order(seed).alias("o"))
    return written(base.withColumn("s", slice_of(F.col("o"))), "mix-sizes")


def mix_plan(base: DataFrame, weights=WEIGHTS, budget: float = BUDGET, most: int = MAX_REPEATS) -> tuple[DataFrame, int]:
    """How often each pattern's documents are taken, and how many patterns there are.

    p, whole (times that every document is taken), last_full and edge_slice, until (slices of the seeded
    order, and the place in the last one, whose documents are taken once more), pick (one more document),
    source_size, target. The driver gets one row per pattern, not per document; patterns are as many as
    combinations of sources in use.
    """
    spark = base.sparkSession
    slices = written(base.groupBy("pattern", "s").agg(F.sum("size").alias("words"), F.count(F.lit(1)).alias("n")), "mix-slices")
    rows = slices.groupBy("pattern").agg(F.sum("words").alias("words")).collect()
    patterns = sorted(((r["pattern"], r["words"]) for r in rows), key=lambda x: [(s is None, s or "") for s in x[0] or ()])
    names = sorted({s for p, _ in patterns for s in p or ()}, key=lambda s: (s is None, (s or "").encode("utf-8", "surrogatepass")))
    index = {s: i for i, s in enumerate(names)}
    sizes = [0] * len(names)
    for p, words in patterns:
        for s in set(p or ()):
            sizes[index[s]] += words
    shares = fill_targets(sizes, [weights[i % len(weights)] for i in range(len(names))], budget, most)
    sent = [sum(x) for x in cheapest_flow([(tuple(sorted({index[s] for s in p or ()})), w) for p, w in patterns], [round(x) for x in shares], most)]
    plan = [(p, words, q // words if words else 0, q - (q // words) * words if words else 0, sizes[index[p[0]]] if p else None, shares[index[p[0]]] if p else None) for (p, words), q in zip(patterns, sent, strict=True)]
    plan_df = spark.createDataFrame(plan, f"p {base.schema['pattern'].dataType.simpleString()}, held long, whole long, part long, source_size long, target double")
    # where each slice of the seeded order begins, per pattern: a window over slices, not over documents
    before = F.sum("words").over(Window.partitionBy("pattern").orderBy("s").rowsBetween(Window.unboundedPreceding, -1))
    marks = slices.withColumn("before", F.coalesce(before, F.lit(0))).join(plan_df, F.col("pattern").eqNullSafe(F.col("p"))).select("p", F.col("s").alias("m"), "before", "words", "part")
    cut = marks.where((F.col("before") < F.col("part")) & (F.col("before") + F.col("words") > F.col("part")))
    # only the slice in which a pattern's share ends is ranked document by document
    edge = base.join(hinted(cut, len(plan)), F.col("pattern").eqNullSafe(F.col("p")) & (F.col("s") == F.col("m")))
    sofar = F.sum("size").over(Window.partitionBy("pattern").orderBy("o", "doc_id").rowsBetween(Window.unboundedPreceding, -1))
    edge = edge.withColumn("sofar", F.col("before") + F.coalesce(sofar, F.lit(0)))
    # a document fits while the words before it and its own stay within the share
    last = edge.where(F.col("sofar") + F.col("size") <= F.col("part")).groupBy(F.col("p").alias("pl")).agg(F.max(F.struct("o", "doc_id", (F.col("sofar") + F.col("size")).alias("sum"))).alias("u"))
    ends = cut.join(last, F.col("p").eqNullSafe(F.col("pl")), "left").select(F.col("p").alias("pe"), F.col("m").alias("edge_slice"), F.struct("u.o", "u.doc_id").alias("until"), (F.col("part") - F.coalesce("u.sum", "before")).alias("gap"))
    passed = marks.where((F.col("part") > 0) & (F.col("before") + F.col("words") <= F.col("part"))).groupBy(F.col("p").alias("pm")).agg(F.max("m").alias("last_full"))
    full = plan_df.join(ends, F.col("p").eqNullSafe(F.col("pe")), "left").join(passed, F.col("p").eqNullSafe(F.col("pm")), "left").select("p", "whole", "source_size", "target", "edge_slice", "until", "last_full", "gap")
    # what is left of the share goes to the one document not yet taken whose size is nearest to it
    chosen = base.join(hinted(full, len(plan)), F.col("pattern").eqNullSafe(F.col("p")))
    miss = F.abs(F.col("size") - F.col("gap"))
    extra = chosen.where(~once_more(F.col("o"), F.col("s"), F.col("doc_id")) & (miss < F.col("gap"))).groupBy(F.col("p").alias("px")).agg(F.min(F.struct(miss, "o", "doc_id")).alias("x")).select("px", F.struct("x.o", "x.doc_id").alias("pick"))
    out = full.join(extra, F.col("p").eqNullSafe(F.col("px")), "left").drop("px", "gap")
    return written(out, "mix-plan"), len(plan)


def hinted(frame: DataFrame, patterns: int) -> DataFrame:
    """A frame of one row per pattern, broadcast if the patterns are few enough."""
    return F.broadcast(frame) if patterns * 256 < 8 << 20 else frame


def once_more(order: Column, part: Column, doc_id: Column) -> Column:
    """Whether a document lies in the stretch of the seeded order that is taken once more."""
    at = F.struct(order.alias("o"), doc_id.alias("doc_id"))
    return F.coalesce((part <= F.col("last_full")) | ((part == F.col("edge_slice")) & (at <= F.col("until"))), F.lit(False))


def copies(order: Column, part: Column, doc_id: Column) -> Column:
    """How often a document is taken, from the row of mix_plan() that is joined to it."""
    picked = F.coalesce(F.struct(order.alias("o"), doc_id.alias("doc_id")) == F.col("pick"), F.lit(False))
    return F.coalesce("whole", F.lit(0)) + (once_more(order, part, doc_id) | picked).cast("long")


def mix_sources(docs: DataFrame, membership: Column | None = None, size: Column | None = None, weights=WEIGHTS, budget: float = BUDGET, most: int = MAX_REPEATS, seed: int = 9) -> DataFrame:
    """One row per document: doc_id, size, pattern (its sources), source_size and target (of its first source), copies, taken.

    membership: an array of source names (default: the one source, null included).
    """
    base = sized(docs, membership, size, seed)
    plan, n = mix_plan(base, weights, budget, most)
    out = base.join(hinted(plan, n), F.col("pattern").eqNullSafe(F.col("p")), "left")
    return out.select("doc_id", "size", "pattern", "source_size", "target", copies(F.col("o"), F.col("s"), F.col("doc_id")).alias("copies")).withColumn("taken", F.col("copies") * F.col("size"))


def op9_mix_sources(spark, sf_dir: str) -> DataFrame:
    """All documents mixed to the targets of their sources; see the module for nulls, ties, repeated rows and empty tables."""
    out = mix_sources(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "size", "source_size", "target", "taken", F.col("pattern")[0].alias("source"))


def mixed_documents(docs: DataFrame, seed: int = 9) -> DataFrame:
    """docs with each row repeated as often as the mix takes it, rows not taken gone.

    A row's copies follow from its own columns and its pattern's row of the plan, so rows that share a doc_id are
    decided apart and no document is shuffled.
    """
    plan, n = mix_plan(sized(docs, None, None, seed))
    # rows travel in one struct, so no column can clash
    rows = docs.select(F.struct(*docs.columns).alias("row"), F.array("source").alias("pattern"), "doc_id", seeded_order(seed).alias("o")).withColumn("s", slice_of(F.col("o")))
    times = rows.join(hinted(plan, n), F.col("pattern").eqNullSafe(F.col("p"))).select("row", copies(F.col("o"), F.col("s"), F.col("doc_id")).alias("times")).where("times > 0")
    return times.select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("times")))).select("row.*")
