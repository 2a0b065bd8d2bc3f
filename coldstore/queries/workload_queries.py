"""The experiment workloads on the given tables: measured ratios, and costs from them.

Sizes are scaled down (bales of 256 KiB to 1 MiB, blocks of 1 to 256 KiB, dictionaries of 4 to 256 KiB), so a
dictionary is a far larger part of a bale than in an archive of real size; every row shows its parameters.
Dictionaries are targeted ones of 1,023-byte segments, built with the accelerated construction by its rule
(no shrink at these shares of a bale), with the uniform ones beside them as a baseline. They are charged
(ratio_total). Settings are fixed beforehand and alike for every method.

Ratios have no SQL; each experiment has a query `..._cells` that has: its grid, the raw bytes of every cell, and
that every cell is stored in fewer.
"""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from coldstore.functions.units import cents
from coldstore.operators import bales, measure
from coldstore.operators import dictionary as dc
from coldstore.operators.codecs import LENGTHS, bale_lengths, codec_of, encode_blocks, stored_lengths
from coldstore.params import RdConfig, as_values, candidates, frame, hardware_rows, profile_of, sla_rows
from coldstore.plans import planner
from coldstore.queries.bale_queries import BALE, digest, placed
from coldstore.queries.codec_queries import DICT, SEG, chain, sections_of
from coldstore.queries.common import REC, Registry, blocks, offsets
from coldstore.queries.costs import PRICED
from coldstore.runtime import discard, once, scratch_path, shuffle_width, side_by_side, small_batches, written
from coldstore.sources.records import DOC_INDEX_ENTRY, records

register = Registry()
WIDE = 1 << 20
KIB = 1 << 10
SMALL_BLOCKS = (4 << 10, 16 << 10, 64 << 10)
SIZES_OF_BALES = f"{offsets('documents')}, t AS (SELECT sum(n) AS total FROM rec), bl AS (SELECT b AS bale_id, least({WIDE}, total - b*{WIDE}) AS raw_bytes FROM t, range(0, CAST(ceil(total/{WIDE}.0) AS BIGINT)) r(b))"
ALL_BLOCKS = tuple(x * KIB for x in (1, 4, 16, 64, 256))
ALL_DICTS = tuple(x * KIB for x in (4, 8, 16, 32, 64, 128, 256))


def union(frames):
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def experiment(name, cells, table="documents", more=False):
    """Registers a measured query and the query of its cells: `cells` are rows of the parameters that name them.

    more: the measured query has other cells besides.
    """

    def keep(f):
        def measure_once(spark, sf):
            return once(spark, ("experiment", name, sf), lambda: written(f(spark, sf), "experiment"))

        measure_once.__doc__ = f.__doc__
        register(name)(measure_once)
        keys = list(cells[0])
        tables = sorted({c["records"] for c in cells}) if "records" in keys else [table]
        total = " UNION ALL ".join(f"SELECT '{t}' AS t, CAST(sum(length(h)//2) AS BIGINT) AS raw FROM ({REC[t]})" for t in tables)
        match = "t = records" if "records" in keys else "true"

        @register(f"{name}_cells", f"WITH {as_values(cells, 'cell')}, tot AS ({total}) SELECT cell.*, raw, true AS smaller FROM cell JOIN tot ON {match}")
        def cells_of(spark, sf):
            out = measure_once(spark, sf)
            if more:
                out = out.join(F.broadcast(frame(spark, cells)), keys, "left_semi")
            return out.select(*(F.col(k).cast("string" if isinstance(cells[0][k], str) else "long").alias(k) for k in keys), "raw", (F.col("stored") < F.col("raw")).alias("smaller"))

        return f

    return keep


def measured(raw, block, names, held=None, rd=None, charged=None, spread=False, extra=0, **tags):
    """One row per codec: raw, stored, ratio and the tags. `charged`: the sections to charge, if held are composites of them.

    spread adds the distribution over blocks; extra bytes (an index) are charged to every codec.
    """
    charge = {n: extra + (measure.dictionary_cost(held if charged is None else charged) if n[:2] in ("rd", "hy") else 0) for n in names}
    return priced_lengths(lengths(raw, {n: codec_of(n, rd) for n in names}, held), {n: (charge[n], {"codec": n, "block_bytes": block, **tags}) for n in names}, spread)


def spread(raw):
    """Blocks dealt by bale to many tasks: written ones lie in few files, and encoding takes far longer than moving them."""
    spark = raw.sparkSession
    small_batches(spark, 256)
    tasks = max(4 * spark.sparkContext.defaultParallelism, shuffle_width(spark))
    return raw.repartition(tasks, "bale_id").sortWithinPartitions("bale_id", "block_no")


def lengths(raw, codecs, held=None, tiles=None):
    """Bytes of each block under each codec, all from one pass over the blocks."""
    return written(stored_lengths(spread(raw), codecs, held, tiles), "lengths")


TILED = 64 * KIB


def measured_tiles(x, sizes, names, held=None, rd=None, charged=None, spread=False, **tags):
    """measured() at several block sizes up to 64 KiB, which a bale is made up of: one pass, and one lookup of matches for all."""
    cells = {f"{n}-{b}": (n, b) for b in sizes for n in names}
    charge = measure.dictionary_cost(held if charged is None else charged) if held else 0
    stored = lengths(x.blocks(TILED), {c: codec_of(n, rd) for c, (n, _) in cells.items()}, held, {c: b for c, (_, b) in cells.items() if b < TILED})
    return priced_lengths(stored, {c: (charge if n[:2] in ("rd", "hy") else 0, {"codec": n, "block_bytes": b, **tags}) for c, (n, b) in cells.items()}, spread)


def in_place(bale, kinds):
    """For bale_lengths(): the dictionary of each label, made from the bale that it is for; kinds: label -> (kind, settings)."""

    def build(number, data, known, freq):
        seen = dc.screen(known)
        for label, (kind, c) in kinds.items():
            d = None if kind is None else dc.uniform_section(data, bale, c) if kind == "uniform" else dc.targeted_section(number, data, known, freq, bale, c, seen)
            yield label, d, d

    return build


def coded(sizes, plan):
    """Codecs and tiles of each label of plan, label -> (names, settings, tags), as bale_lengths() takes them."""
    return {label: ({f"{label} {n}-{b}": codec_of(n, c) for b in sizes for n in names}, {f"{label} {n}-{b}": b for b in sizes for n in names if b < TILED}) for label, (names, c, _) in plan.items()}


def priced_bales(stored, sizes, plan, spread=False):
    """A row for each codec and size of each label, as measured_tiles() has them."""
    held = {r["name"]: r["n"] for r in stored.where(F.col("name").startswith("held ")).groupBy("name").agg(F.sum("stored_len").alias("n")).collect()}
    return priced_lengths(stored, {f"{label} {n}-{b}": (held.get(f"held {label}", 0), {"codec": n, "block_bytes": b, **tags}) for label, (names, _, tags) in plan.items() for b in sizes for n in names}, spread)


def measured_bales(x, sizes, plan, spread=False):
    """measured_tiles() for many dictionaries of bales that stand alone, label -> (names, kind, settings, tags): one pass.

    A task makes a bale's dictionaries where it encodes the bale: neither they nor the blocks are sent or written for each.
    """
    kinds, plan = {label: (kind, c) for label, (_, kind, c, _) in plan.items()}, {label: (names, c, tags) for label, (names, _, c, tags) in plan.items()}
    stored = written(bale_lengths(x.whole(), coded(sizes, plan), in_place(x.bale, kinds), TILED), "lengths")
    x.discard()
    return priced_bales(stored, sizes, plan, spread)


def priced_lengths(stored, cells, spread=False):
    """One row for each name in lengths(): cells has the bytes charged to it and the columns that say what it is."""
    rows = []
    for n, (charge, tags) in cells.items():
        own = stored.where(F.col("name") == n)
        r, more = measure.ratio(own, dictionary_bytes=charge), []
        if spread:
            more = ["mean", "q1", "median", "q3"]
            r = r.crossJoin(measure.distribution(own))
        rows.append(r.select(*[F.lit(v).alias(k) for k, v in tags.items()], "raw", "stored", "ratio_payload", "ratio_total", *more))
    return union(rows)


class Bench:
    """A table's bales, blocks and gram frequencies, each made once, and dictionaries over them."""

    def __init__(self, spark, sf, table="documents", order="homogenised", bale=WIDE) -> None:
        self.bale, self.cut, self.freq = bale, {}, None
        self.placed = written(placed(spark, sf, table, order, bale), "placed")

    def blocks(self, size):
        if size not in self.cut:
            self.cut[size] = written(bales.cut_blocks(self.placed, size), "blocks")
        return self.cut[size]

    def whole(self):
        """Each bale in one row with its grams."""
        return dc.whole_bales(self.placed, self.frequencies(), self.bale)

    def discard(self):
        """Delete what was written, once nothing reads it any more."""
        for df in (self.placed, self.freq, *self.cut.values()):
            if df is not None:
                discard(df)

    def frequencies(self):
        if self.freq is None:
            self.freq = written(dc.sampled_frequencies(dc.pieces_of(self.placed), RdConfig(dict_bytes=max(ALL_DICTS))), "grams")
        return self.freq

    def targeted(self, size, k=1, segment=SEG, shrink="auto", independent=False):
        """Sections of the targeted, accelerated construction."""
        c = RdConfig(dict_bytes=size, segment_bytes=segment, k=k, shrink=shrink)
        return {n: d["bytes"] for n, d in dc.build_chain(self.placed, self.bale, c, independent=independent, freq=self.frequencies()).items()}

    def uniform(self, size, segment=SEG):
        return sections_of(dc.uniform_dictionary(self.placed, self.bale, size, segment))


@experiment("ratio_by_block_adaptive", [{"codec": n, "block_bytes": b, "records": t} for t in ("documents", "pages") for b in ALL_BLOCKS for n in ("zlib", "xz", "bz2")])
def ratio_by_block_adaptive(spark, sf):
    """Ratio and its spread over blocks, by block size, for the adaptive codecs, on documents and pages."""
    rows = []
    for t in ("documents", "pages"):
        x = Bench(spark, sf, t)
        rows += [measured(x.blocks(b), b, ("zlib", "xz", "bz2"), spread=True, records=t) for b in ALL_BLOCKS]
    return union(rows)


BY_DICT = [(t, k, d) for t in ("pages", "documents") for k in ("targeted", "uniform") for d in ALL_DICTS]
#: Cells that the SQL of ratio_by_dict_cells names; ratio_by_dict measures all of BY_DICT.
BY_DICT_CELLS = [("pages", "targeted", d) for d in ALL_DICTS] + [(t, k, d) for t, k in (("documents", "targeted"), ("documents", "uniform"), ("pages", "uniform")) for d in (8 * KIB, 32 * KIB, 128 * KIB)]


@experiment("ratio_by_dict", [{"records": t, "kind": k, "dict_bytes": d, "block_bytes": b} for t, k, d in BY_DICT_CELLS for b in (4 * KIB, 64 * KIB)], more=True)
def ratio_by_dict(spark, sf):
    """Ratio of the relative-dictionary codec and its spread by dictionary size at two block sizes, dictionary charged.

    Pages and documents, targeted and uniform dictionaries, seven sizes each.
    """

    def rows(table):
        plan = {f"{k} {d}": (("rd-zzz",), k, RdConfig(dict_bytes=d, segment_bytes=SEG), {"records": t, "kind": k, "dict_bytes": d}) for t, k, d in BY_DICT if t == table}
        return measured_bales(Bench(spark, sf, table), (4 * KIB, 64 * KIB), plan, spread=True)

    return union(side_by_side(rows, [("pages",), ("documents",)]))


@register("order_effect")
def order_effect(spark, sf):
    """Each bale's ratio with clustered and homogenised arrival, targeted dictionaries."""
    rows = []
    for order in ("clustered", "homogenised"):
        x = Bench(spark, sf, order=order, bale=BALE)
        held = x.targeted(DICT)
        stored = lengths(x.blocks(64 << 10), {n: codec_of(n) for n in ("zlib", "xz", "rd-zzz")}, held)
        for n in ("zlib", "xz", "rd-zzz"):
            r = measure.ratio(stored.where(F.col("name") == n), ("bale_id",))
            rows.append(r.select(F.lit(order).alias("arrival"), F.lit(n).alias("codec"), "bale_id", "raw", "stored", "ratio_payload"))
    return union(rows)


@register("order_effect_blocks", f"WITH {blocks('documents', BALE, 64 << 10, 'homogenised')} SELECT bale_id, block_no, md5(h) AS digest FROM blk")
def order_effect_blocks(spark, sf):
    """What the homogenised bales of order_effect hold."""
    return bales.cut_blocks(placed(spark, sf, order="homogenised"), 64 << 10).select("bale_id", "block_no", digest().alias("digest"))


@register("order_table_reference", None)
def order_table_reference(spark, _):
    """Published ratios per bale in both orders, with plain and size-weighted averages."""
    from coldstore.params import ORDER_BALE_GIB, ORDER_RATIOS

    names = [(o, c) for o in ("original", "homogenised") for c in ("zlib", "xz", "rd08")]
    rows = [{"bale": i, "gib": float(g), "arrival": o, "codec": c, "ratio": v} for i, (g, row) in enumerate(zip(ORDER_BALE_GIB, ORDER_RATIOS, strict=True)) for (o, c), v in zip(names, row, strict=True)]
    df = frame(spark, rows)
    return df.groupBy("arrival", "codec").agg(F.round(F.avg("ratio"), 4).alias("avg_unweighted"), F.round(F.sum(F.col("ratio") * F.col("gib")) / F.sum("gib"), 4).alias("avg_weighted"), F.round(F.stddev("ratio"), 4).alias("spread"))


def _order_sql():
    from coldstore.params import ORDER_BALE_GIB, ORDER_RATIOS

    names = [(o, c) for o in ("original", "homogenised") for c in ("zlib", "xz", "rd08")]
    rows = [{"bale": i, "gib": float(g), "arrival": o, "codec": c, "ratio": v} for i, (g, row) in enumerate(zip(ORDER_BALE_GIB, ORDER_RATIOS, strict=True)) for (o, c), v in zip(names, row, strict=True)]
    return "WITH " + as_values(rows, "t") + " SELECT arrival, codec, round(avg(ratio), 4) AS avg_unweighted, round(sum(ratio*gib)/sum(gib), 4) AS avg_weighted, round(stddev_samp(ratio), 4) AS spread FROM t GROUP BY 1, 2"


register.oracles["order_table_reference"] = _order_sql()


@experiment("ratio_grid", [{"codec": n, "dict_bytes": d, "block_bytes": b} for b in SMALL_BLOCKS for n, d in [("zlib", 0), ("xz", 0), *(("rd-zzz", d) for d in ALL_DICTS)]])
def ratio_grid(spark, sf):
    """Methods by block size on whole bales: adaptive codecs and targeted dictionaries of seven sizes."""
    plan = {"adaptive": (("zlib", "xz"), None, None, {"dict_bytes": 0})} | {f"targeted {d}": (("rd-zzz",), "targeted", RdConfig(dict_bytes=d, segment_bytes=SEG), {"dict_bytes": d}) for d in ALL_DICTS}
    return measured_bales(Bench(spark, sf), SMALL_BLOCKS, plan)


def pooled_lengths(x, sizes, plan, step_bytes=dc.CHAIN_BYTES):
    """bale_lengths() with dictionaries of chains, label -> (names, settings, tags): bales go through in steps of so many bytes.

    In a step, chains that differ in k only share a task, the others run side by side, and so does the encoding of the step
    before. Only a step's sections travel, and the driver keeps those that the next step needs.
    """
    spark, step = x.placed.sparkSession, max(1, step_bytes // x.bale)
    whole = written(x.whole().withColumn("step", F.floor(F.col("bale_id") / step).cast("int")), "whole", "step")
    x.discard()
    chains = {}
    for label, (_, c, _) in plan.items():
        chains.setdefault(c.dict_bytes, {})[c.k] = (label, c)
    path, last = scratch_path(spark, "lengths"), {label: {} for label in plan}

    def build_chains(part, d):
        own = chains[d]
        made = dc.chain_step(part, x.bale, next(iter(own.values()))[1], {k: last[label] for k, (label, _) in own.items()})
        return {label: made[k] for k, (label, _) in own.items()}

    def encode(part, sections):
        held = spark.sparkContext.broadcast(sections)

        def build(bale, *_):
            for label, (_, c, _) in plan.items():
                own = held.value[label]
                yield label, b"".join(own[n] for n in dc.pool_ids(bale, c.k) if n in own), own.get(bale, b"")

        bale_lengths(part, coded(sizes, plan), build, TILED).write.mode("append").parquet(path)
        held.unpersist()

    before = []
    for i in [r[0] for r in whole.select("step").distinct().orderBy("step").collect()]:
        part = whole.where(F.col("step") == i)
        made = side_by_side(lambda call, *a: call(*a), [*((build_chains, part, d) for d in chains), *before])
        new = {label: s for m in made[: len(chains)] for label, s in m.items()}
        before = [(encode, part, {label: last[label] | new[label] for label in plan})]
        last = {label: {n: s for n, s in new[label].items() if n > (i + 1) * step - c.k} for label, (_, c, _) in plan.items()}
    for call, *a in before:
        call(*a)
    discard(whole)
    return spark.read.schema(LENGTHS).parquet(path) if before else spark.createDataFrame([], LENGTHS)


POOLED = [(d, k) for d in (4 * KIB, 8 * KIB, 16 * KIB) for k in (1, 2, 4, 6)]


@experiment("pooled_ratio_grid", [{"section_bytes": d, "k": k, "pool_bytes": d * k} for d, k in POOLED])
def pooled_ratio_grid(spark, sf):
    """Single and pooled adaptive dictionaries by section size, 16 KiB blocks."""
    x = Bench(spark, sf, bale=384 * KIB)
    plan = {f"{d} of {k}": (("rd-zzz",), RdConfig(dict_bytes=d, segment_bytes=SEG, k=k), {"section_bytes": d, "k": k, "pool_bytes": d * k}) for d, k in POOLED}
    stored = pooled_lengths(x, (16 * KIB,), plan)
    return priced_bales(stored, (16 * KIB,), plan).select("section_bytes", "k", "pool_bytes", "raw", "stored", "ratio_payload", "ratio_total")


@register("pool_overlap")
def pool_overlap(spark, sf):
    """Grams that consecutive sections share: built independently against built in view of each other."""
    rows = []
    for independent in (True, False):
        _, built = chain(spark, sf, independent=independent)
        import numpy as np

        codes = {n: np.unique(dc.gram_codes(d["bytes"], 8)) for n, d in built.items()}
        for n in sorted(codes)[1:]:
            both = len(np.intersect1d(codes[n], codes[n - 1]))
            rows.append({"bale_id": n, "independent": str(independent), "grams": len(codes[n]), "shared": both})
    return frame(spark, rows)


@experiment("shrink_ablation", [{"codec": "rd-zzz", "shrink": x} for x in (1, 8, 16)])
def shrink_ablation(spark, sf):
    """Front-loading by epoch shrink: bytes looked at, seconds of construction, and ratio."""
    x, rows = Bench(spark, sf), []
    x.targeted(DICT)  # what all share is made beforehand
    for shrink in (1, 8, 16):
        unit = dc.epoch_bytes(WIDE, DICT, SEG, shrink)
        start = time.perf_counter()
        held = x.targeted(DICT, shrink=shrink)
        seconds = time.perf_counter() - start
        rows.append(measured_tiles(x, (16 << 10,), ("rd-zzz",), held, RdConfig(dict_bytes=DICT), shrink=shrink, epoch_bytes=unit, looked_at=unit * (DICT // SEG), seconds=seconds))
    return union(rows)


@register("construction_bytes", f"WITH {SIZES_OF_BALES}, e AS (SELECT bale_id, shrink, unit, raw_bytes, unnest(range(0, CAST(ceil(raw_bytes/unit) AS BIGINT))) AS epoch FROM bl, (VALUES {', '.join(f'({x}, {dc.epoch_bytes(WIDE, DICT, SEG, x)}.0)' for x in (1, 8, 16))}) u(shrink, unit)), o AS (SELECT *, row_number() OVER (PARTITION BY bale_id, shrink ORDER BY md5('42:' || bale_id || ':' || epoch), epoch) AS place FROM e) SELECT CAST(shrink AS BIGINT) AS shrink, CAST(sum(least(unit, raw_bytes - epoch*unit)) AS BIGINT) AS bytes FROM o WHERE place <= {DICT // SEG} GROUP BY 1")
def construction_bytes(spark, sf):
    """Bytes that the construction shuffles at each shrink: those of the chosen epochs, and no others."""
    p = written(placed(spark, sf, order="homogenised", bale=WIDE), "placed")
    sizes = p.groupBy("bale_id").agg(F.sum("take").alias("raw_bytes"))
    rows = []
    for shrink in (1, 8, 16):
        unit = dc.epoch_bytes(WIDE, DICT, SEG, shrink)
        only = written(dc.epoch_order(sizes, unit, 42, DICT // SEG).select("bale_id", "epoch", "start", "place"), "epochs")
        rows.append(dc.chosen_epochs(p, only, unit).agg(F.lit(shrink).cast("long").alias("shrink"), F.sum("raw_len").cast("long").alias("bytes")))
    return union(rows)


@experiment("url_order_effect", [{"codec": n, "arrival": o} for o in ("homogenised", "url") for n in ("zlib", "xz", "rd-zzz", "rd-xxx")], "pages")
def url_order_effect(spark, sf):
    """Pages in homogenised and URL order; the document index that URL order needs is charged to its ratio_total."""
    rows = []
    for order in ("homogenised", "url"):
        x = Bench(spark, sf, "pages", order)
        index = DOC_INDEX_ENTRY * x.placed.select("rec_id").distinct().count() if order == "url" else 0
        rows.append(measured(x.blocks(64 << 10), 64 << 10, ("zlib", "xz", "rd-zzz", "rd-xxx"), x.targeted(DICT), RdConfig(dict_bytes=DICT), arrival=order, extra=index, index_bytes=index))
    return union(rows)


@experiment("backend_variants", [{"codec": n, "block_bytes": b} for b in SMALL_BLOCKS for n in ("rd-uuu", "rd-zzz", "rd-xxx", "rd-bbb")])
def backend_variants(spark, sf):
    """The three streams packed by different coders, by block size."""
    x = Bench(spark, sf)
    held = x.targeted(32 << 10)
    return union([measured(x.blocks(b), b, ("rd-uuu", "rd-zzz", "rd-xxx", "rd-bbb"), held, RdConfig(dict_bytes=32 << 10)) for b in SMALL_BLOCKS])


@experiment("hybrid_effect", [{"codec": n} for n in ("zlib", "hybrid-zdict", "zstd", "hybrid-zstd", "rd-zzz", "rdself-zzz")])
def hybrid_effect(spark, sf):
    """Adaptive codecs with and without the dictionary to start from, and the parse with and without the block's own past."""
    x = Bench(spark, sf)
    return measured_tiles(x, (16 << 10,), ("zlib", "hybrid-zdict", "zstd", "hybrid-zstd", "rd-zzz", "rdself-zzz"), x.targeted(32 << 10), RdConfig(dict_bytes=32 << 10))


@experiment("layout_variants", [{"layout": l, "min_len": m} for l in ("fixed", "vbyte", "planes") for m in (8, 12, 20)])
def layout_variants(spark, sf):
    """Offset layouts and minimal match lengths of the relative-dictionary codec."""
    x = Bench(spark, sf)
    held = x.targeted(32 << 10)
    kinds = {f"{l}-{m}": (l, m) for l in ("fixed", "vbyte", "planes") for m in (8, 12, 20)}
    stored = lengths(x.blocks(16 << 10), {n: codec_of("rd-zzz", RdConfig(layout=l, min_len=m)) for n, (l, m) in kinds.items()}, held)
    charge = measure.dictionary_cost(held)
    return priced_lengths(stored, {n: (charge, {"codec": "rd-zzz", "block_bytes": 16 << 10, "layout": l, "min_len": m}) for n, (l, m) in kinds.items()})


KINDS = ("random", "uniform", "targeted", "naive pool of 3", "adaptive pool of 3")


@experiment("dictionary_baselines", [{"codec": "rd-zzz", "kind": k} for k in KINDS])
def dictionary_baselines(spark, sf):
    """Random, uniform, targeted, naively pooled and adaptively pooled dictionaries of equal section size."""
    size, x = 8 << 10, Bench(spark, sf, bale=BALE)
    alone, pooled = x.targeted(size, 3, independent=True), x.targeted(size, 3)
    kinds = {
        "random": (sections_of(dc.random_dictionary(x.placed, BALE, size, SEG)), None),
        "uniform": (x.uniform(size), None),
        "targeted": (alone, None),
        "naive pool of 3": (dc.compose(alone, 3), alone),
        "adaptive pool of 3": (dc.compose(pooled, 3), pooled),
    }
    return union([measured(x.blocks(16 << 10), 16 << 10, ("rd-zzz",), held, RdConfig(dict_bytes=size), charged, kind=kind) for kind, (held, charged) in kinds.items()])


def measured_candidates(spark, sf, table="documents", bale=WIDE):
    """Configurations with ratios measured on a table, dictionary charged, priced with the reference profiles."""

    def build():
        x = Bench(spark, sf, table, bale=bale)
        held = x.targeted(DICT)
        charge = measure.dictionary_cost(held)
        rows = []
        for b in (4 << 10, 16 << 10):
            for n in ("none", "zlib", "xz", "rd-zzz"):
                r = measure.ratio(encode_blocks(x.blocks(b), codec_of(n, RdConfig(dict_bytes=DICT)), held if n[:2] == "rd" else None))
                prof = {k: float(v) for k, v in vars(profile_of("rd08" if n[:2] == "rd" else n)).items()}
                ratio = (F.col("stored") + (charge if n[:2] == "rd" else 0)) / F.col("raw")
                rows.append(r.select(F.lit(f"{n}-{b}").alias("config"), F.lit("rd08" if n[:2] == "rd" else n).alias("codec"), F.lit(b / 1024).alias("block_kib"), F.lit(1).cast("long").alias("k"), ratio.alias("ratio"), *[F.lit(v).alias(k) for k, v in prof.items()]))
        return written(union(rows), "candidates")

    return once(spark, ("candidates", sf, table, bale), build)


@register("cost_table_measured")
def cost_table_measured(spark, sf):
    """Costs of a 64 GiB bale at three service levels with ratios measured here."""
    slas = [*sla_rows((365.0,), (16.0,)), *sla_rows((365.0,), (1024.0,)), *sla_rows((31.0,), (16.0,))]
    df = planner.price(frame(spark, slas), frame(spark, hardware_rows()), measured_candidates(spark, sf))
    return df.select("sla", "config", F.round("ratio", 6).alias("ratio"), cents(F.col("total")).alias("total"), "compliant")


@register("plan_measured")
def plan_measured(spark, sf):
    """Records to bales to blocks to measured ratios to the cheapest compliant configuration."""
    slas = sla_rows((31.0, 365.0), (16.0, 1024.0))
    df = planner.price(frame(spark, slas), frame(spark, hardware_rows()), measured_candidates(spark, sf))
    return planner.rank_plans(df, 3).select("sla", "rank", "config", cents(F.col("total")).alias("total"), cents(F.col("regret")).alias("regret"))


SLA_SQL = "ev AS (SELECT octet_length(encode(strftime(ts, '%Y-%m-%d %H:%M:%S') || ' ' || user_id || ' ' || event_type || ' ' || props)) + 1 AS n, CAST(ts AS DATE) AS d FROM events), per AS (SELECT d, sum(n) AS bytes, count(*) AS hits FROM ev GROUP BY 1), rate AS (SELECT avg(bytes)/1073741824.0 AS ingest_gib_day, sum(hits)/count(*) AS hits_day, sum(bytes) AS total FROM per)"


def _rates(spark, sf):
    """Ingest rate and access rate as the event log shows them: bytes and requests a day."""
    ev = records(spark, "events", sf).groupBy(F.to_date("ts").alias("d")).agg(F.sum("n_bytes").alias("bytes"), F.count(F.lit(1)).alias("hits"))
    return ev.agg((F.avg("bytes") / 2**30).alias("ingest_gib_day"), (F.sum("hits") / F.count(F.lit(1))).alias("hits_day"), F.sum("bytes").alias("total"))


@register("sla_from_events", f"WITH {SLA_SQL} SELECT round(ingest_gib_day*1073741824.0, 6) AS ingest_bytes_day, round(hits_day, 6) AS hits_day, round(hits_day/1000.0, 6) AS q FROM rate")
def sla_from_events(spark, sf):
    """q counts one request in a thousand events against each stored GiB."""
    return _rates(spark, sf).select(F.round(F.col("ingest_gib_day") * 2**30, 6).alias("ingest_bytes_day"), F.round("hits_day", 6).alias("hits_day"), F.round(F.col("hits_day") / 1000, 6).alias("q"))


ALL = candidates()


@register("plan_from_events", f"WITH {SLA_SQL}, {as_values([{'retain_days': d} for d in (31.0, 365.0, 2555.0)], 'ret')}, sla AS (SELECT 'd' || CAST(CAST(retain_days AS INT) AS VARCHAR) AS sla, retain_days, hits_day/1000.0 AS q, 1.0::DOUBLE AS latency_s, 64.0::DOUBLE AS ingest_gib_day, 2.0::DOUBLE AS publish_days FROM ret, rate), {as_values(hardware_rows(), 'hw')}, {as_values(ALL, 'cand')}, {PRICED} SELECT sla, arg_min(config, total) AS config, round(100*min(total), 4) AS total FROM cost WHERE ok_publish AND ok_retain AND ok_latency GROUP BY 1")
def plan_from_events(spark, sf):
    """Plans for three retention times at the measured access rate."""
    ret = frame(spark, [{"retain_days": d} for d in (31.0, 365.0, 2555.0)])
    slas = ret.crossJoin(_rates(spark, sf)).select(F.concat(F.lit("d"), F.col("retain_days").cast("int").cast("string")).alias("sla"), "retain_days", (F.col("hits_day") / 1000).alias("q"), F.lit(1.0).alias("latency_s"), F.lit(64.0).alias("ingest_gib_day"), F.lit(2.0).alias("publish_days"))
    best = planner.plan(planner.price(slas, frame(spark, hardware_rows()), frame(spark, ALL)))
    return best.select("sla", "config", cents(F.col("total")).alias("total"))


def _archive_roundtrip(name, table, codec):
    @register(name, f"WITH {blocks(table, BALE, 16 << 10)} SELECT bale_id, block_no, md5(h) AS digest FROM blk")
    def query(spark, sf):
        from coldstore.operators import archive as ar
        from coldstore.queries.codec_queries import archived

        return ar.restore(archived(spark, sf, codec, table)).select("bale_id", "block_no", digest().alias("digest"))


_archive_roundtrip("archive_orders", "orders", "rd-zzz")
_archive_roundtrip("archive_conversations", "conversations", "rd-zzz")
_archive_roundtrip("archive_pages", "pages", "hybrid-zstd")


@register("dedup_documents", "SELECT count(*) AS records, count(DISTINCT md5(text)) AS distinct_records, CAST(sum(octet_length(encode(text))) AS BIGINT) AS bytes, CAST((SELECT sum(n) FROM (SELECT max(octet_length(encode(text))) AS n FROM documents GROUP BY md5(text))) AS BIGINT) AS distinct_bytes FROM documents WHERE text IS NOT NULL")
def dedup_documents(spark, sf):
    """Exact copies removed before compression, as related practice."""
    r = records(spark, "documents", sf).select(F.sha2("payload", 256).alias("h"), "n_bytes")
    per = r.groupBy("h").agg(F.count(F.lit(1)).alias("c"), F.max("n_bytes").alias("n"))
    return per.agg(F.sum("c").alias("records"), F.count(F.lit(1)).alias("distinct_records"), F.sum(F.col("c") * F.col("n")).alias("bytes"), F.sum("n").alias("distinct_bytes"))


@register("gram_estimate_error")
def gram_estimate_error(spark, sf):
    """How well each sampler finds the most frequent grams."""
    p = written(placed(spark, sf, order="homogenised", bale=1 << 40), "placed")
    pieces = dc.pieces_of(p)
    get = lambda s: dc.sampled_frequencies(pieces, RdConfig(sampler=s, t=64), 1 << 20).select(F.col("code").alias("g"), "freq")
    exact = written(get("exact"), "exact")
    return union([measure.gram_error(exact, get(s), 200).withColumn("sampler", F.lit(s)) for s in ("reservoir", "one_in")])


@register("profile_codecs")
def profile_codecs(spark, sf):
    """Flagfall, cycles per byte and memory measured here over all blocks; timings are never checked."""
    x = Bench(spark, sf)
    return measure.profile_codecs(spread(x.blocks(64 << 10)), {n: codec_of(n) for n in ("none", "zlib", "xz-9", "rd-zzz")}, dictionary=x.targeted(DICT)[0])


QUERIES, ORACLES = register.queries, register.oracles
