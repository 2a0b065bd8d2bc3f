"""The ten operators against brute force, with nulls, empties, ties, repeated rows, empty tables and clashing columns."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from coldstore.llm import bpe, embeddings, jaccard, language, lines, mixing, planes, quality, substring, topk
from coldstore.runtime import scratch_path

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Extra columns with names that the operators use inside.
CLASH = {"component_id": 7, "size": "x", "taken": 1, "name": "n", "text_key": 3, "pattern": 0, "ids": 1, "rank": 2, "kept": "k"}


def corpus(seed=0, n=80):
    """Random documents with copies, near copies, shared passages, shared lines, odd texts, nulls and repeated rows."""
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(60)]
    say = lambda k: " ".join(rng.choice(vocabulary) for _ in range(k))
    passage, shared = say(60), [say(8) for _ in range(4)]
    texts = []
    for i in range(n):
        kind = i % 8
        if kind == 0 and texts:
            texts.append(rng.choice(texts))
        elif kind == 1 and texts:
            words = (rng.choice(texts) or "a b c").split(" ")
            words[rng.randrange(len(words))] = "CHANGED"
            texts.append(" ".join(words))
        elif kind == 2:
            texts.append(f"{say(rng.randrange(40))} {passage}\n{say(5)}")
        elif kind == 3:
            texts.append("\n".join([say(4), shared[0], shared[1], "", say(3), *rng.sample(shared, 2)]))
        else:
            texts.append(f"{say(rng.randrange(1, 90))}.\n{say(rng.randrange(1, 30))}")
    texts += ["", " ", "\n\n", None, "a", "A", "a b c d", "é à ü", "x" * 5000, "A b C d E f", "a b c d e f", "123 456", None]
    rows = [(i, t, rng.choice(["en", "de", None]), rng.choice(["s1", "s2", "S3", None]), None) for i, t in enumerate(texts)]
    rows += [rows[3], rows[3], (None, texts[2], "en", "s1", 1), (None, None, None, None, None), (5, "another text with the same id", "en", "s1", 1)]
    rng.shuffle(rows)
    return rows


@pytest.fixture(scope="module")
def rows():
    return corpus()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, DOCS).repartition(3).withColumns({k: F.lit(v) for k, v in CLASH.items()})


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def low(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def shingles(t):
    w = WORD.findall(low(t or ""))
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def groups(rows, sets):
    """Links per row and components over rows, by comparing all pairs."""
    n, links, root = len(rows), [0] * len(rows), list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(n):
        for j in range(i):
            a, b = sets[i], sets[j]
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                links[i] += 1
                links[j] += 1
                root[find(i)] = find(j)
    least = {}
    for i in range(n):
        r = find(i)
        if rows[i][0] is not None:
            least[r] = min(least.get(r, 1 << 60), rows[i][0])
    return links, [least.get(find(i)) for i in range(n)]


@pytest.mark.parametrize("block", [2048, 3])
def test_jaccard_join(docs, rows, block):
    sets = [shingles(r[1]) for r in rows]
    links, comp = groups(rows, sets)
    want = Counter((r[0], len(s), n, c if s else r[0]) for r, s, n, c in zip(rows, sets, links, comp, strict=True))
    got = Counter(tuple(r) for r in jaccard.jaccard_join(docs, block=block).select("doc_id", "n_shingles", "n_links", "component_id").collect())
    assert got == want


def test_blocks_go_to_few_tiles_and_each_pair_meets_once(spark):
    parts = {10: 1, 11: 1, 12: 100, 13: 7, 20: 1, 28: 50}
    plan = spark.createDataFrame([(1, level, n) for level, n in parts.items()] + [(2, -1, 1)], "grp long, level int, parts int")
    blocks = {r["b"]: (r["level"], r["part"]) for r in plan.select("level", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "grp").select("level", "part", F.xxhash64("grp", "level", "part").alias("b")).collect()}
    rows = jaccard.tile_plan(plan, 75, 64).collect()
    sent, tiles = Counter(r["b"] for r in rows), {}
    assert set(sent) == set(blocks) and max(sent.values()) <= 3 * jaccard.STRIPS
    for r in rows:
        tiles.setdefault((r["tile"], r["two"], r["alone"]), ([], []))[0 if r["left"] else 1].append(blocks[r["b"]])
    met = Counter()
    for (_, two, alone), (left, right) in tiles.items():
        met.update(tuple(sorted((x, y))) for x in left for y in right if two)
        met.update((x, y) for x in left for y in left if x <= y and (not two or alone))
    assert met == Counter({(x, y): 1 for x in blocks.values() for y in blocks.values() if x <= y and y[0] - x[0] <= 1})


@pytest.mark.parametrize("seed", range(4))
def test_signature_tree_join(seed):
    rng = np.random.default_rng(seed)
    base = [np.unique(rng.integers(0, 2**63, rng.integers(1, 200), dtype=np.uint64)) for _ in range(20)]
    sets = []
    for _ in range(150):
        b = base[rng.integers(len(base))]
        keep = b[rng.random(len(b)) > rng.choice([0.0, 0.05, 0.2])]
        sets.append(np.unique(np.append(keep, rng.integers(0, 2**63, rng.integers(0, 5), dtype=np.uint64))))
    sets = [s if len(s) else np.array([1], np.uint64) for s in sets]
    link = lambda a, b: 100 * len(np.intersect1d(a, b)) >= 75 * len(np.union1d(a, b))
    x, y = jaccard.tree_join(sets, None)
    assert {tuple(sorted(p)) for p in zip(x.tolist(), y.tolist(), strict=True)} == {(i, j) for j in range(150) for i in range(j) if link(sets[i], sets[j])}
    x, y = jaccard.tree_join(sets[:60], sets[60:])
    assert set(zip(x.tolist(), y.tolist(), strict=True)) == {(i, j) for i in range(60) for j in range(90) if link(sets[i], sets[60 + j])}


def test_line_dedup(docs, rows):
    for depth in (1, 2, 3):
        distinct = sorted({(r[0], r[1]) for r in rows if r[1] is not None}, key=lambda t: (t[0] is None, t[0] or 0))
        got = {(r["doc_id"], r["text"]): r for r in docs.join(lines.line_dedup(docs, depth, ("text",)).select(F.col("doc_id").alias("d"), F.col("text").alias("t"), "n_lines", "n_removed", F.col("kept").alias("k")).distinct(), F.col("doc_id").eqNullSafe(F.col("d")) & F.col("text").eqNullSafe(F.col("t"))).select("doc_id", "text", "n_lines", "n_removed", F.col("k").alias("kept")).distinct().collect()}
        full = {d: [(i, x) for i, x in enumerate(d[1].split("\n")) if x.strip(" \t\r\x0b\x0c")] for d in distinct}
        starts = defaultdict(list)
        for d in distinct:
            for i in range(len(full[d]) - depth + 1):
                starts[tuple(x for _, x in full[d][i : i + depth])].append((d, i))
        gone = defaultdict(set)
        ids = Counter(d[0] for d in distinct)
        for run in starts.values():
            for d, i in run[1:]:
                gone[d].update(k for k, _ in full[d][i : i + depth])
        for d in distinct:
            if ids[d[0]] > 1:
                continue  # order among rows of one id is by text hash
            r = got[d]
            if any(ids[x[0]] > 1 for t in starts.values() if any(y[0] == d for y in t) for x, _ in t):
                continue
            assert r["n_lines"] == len(full[d]) and r["n_removed"] == len(gone[d])
            assert r["kept"] == "\n".join(x for i, x in enumerate(d[1].split("\n")) if i not in gone[d])
    assert all(r["kept"] is None and r["n_lines"] == 0 for r in lines.line_dedup(docs.where("text IS NULL")).collect())


def test_suffix_array_is_ordered_and_complete(spark):
    text = ["a\nb\na\nb\nc", "b\na\nb\nc\nd", "x\ny"]
    df = spark.createDataFrame(list(enumerate(text)), "doc_id long, text string")
    for depth in (1, 2, 3, 4):
        sa = lines.suffix_array(df, depth).collect()
        got = defaultdict(list)
        for r in sa:
            got[r["rank"]].append(tuple(text[r["doc_id"]].split("\n")[r["ord"] : r["ord"] + depth]))
        runs = Counter(tuple(t.split("\n")[i : i + depth]) for t in text for i in range(len(t.split("\n")) - depth + 1))
        assert all(len(set(v)) == 1 for v in got.values())
        assert {v[0]: len(v) for v in got.values()} == {k: n for k, n in runs.items() if n > 1}


def test_later_runs_are_maximal(spark):
    """Doubling goes on until nothing repeats, past the least length, and overlapping copies make one run."""
    text = ["\n".join("abcdefghijk"), "\n".join("XabcdefghijYhijk"), "q\nq\nq\nq", "lone\na\nend"]
    df = spark.createDataFrame(list(enumerate(text)), "doc_id long, text string")
    assert [h for h, _ in lines.rounds(df, 2)] == [2, 4, 8, 16]
    assert [h for h, _ in lines.rounds(df, 3)] == [2, 3, 6, 12]
    runs = lambda n: sorted((r["doc_id"], r["begin"], r["end"]) for r in lines.later_runs(df, n).collect())
    assert runs(1) == [(1, 1, 11), (1, 12, 16), (2, 1, 4), (3, 1, 2)]
    assert runs(2) == [(1, 1, 11), (1, 12, 16), (2, 1, 4)]
    assert runs(4) == [(1, 1, 11), (1, 12, 16)]
    assert runs(12) == runs(40) == []


@pytest.mark.parametrize("broadcast_bytes", [1 << 20, 0])
def test_top_k(spark, broadcast_bytes):
    rng = np.random.default_rng(3)
    vec = [(i, [float(np.float32(x)) for x in rng.choice([-0.5, 0.25, 0.75], 4)], 0) for i in range(230)]
    vec += [(300, None, 1), (400, [], 1), (401, [1.0, None, 0.0, 0.0], 1), (500, [float("nan")] * 4, 1), (501, [float("inf"), 0.0, 0.0, 0.0], 1), (600, [1.0, 2.0], 1), (601, [1.0, 1.0], 1), (None, [1.0] * 4, 1), (7, vec[7][1], 1), (700, [3e38] * 4, 0)]
    df = spark.createDataFrame(vec, "vec_id long, embedding array<float>, label int").withColumn("score", F.lit("x"))
    got = defaultdict(list)
    out = topk.top_k(df, F.pmod("vec_id", F.lit(100)) == 0, tile=16, block=2, broadcast_bytes=broadcast_bytes)
    for r in sorted(out.collect(), key=lambda r: (r["query_id"], r["rank"])):
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    ok = [(i, [int(np.floor(1024 * float(np.float32(x)))) for x in e]) for i, e, _ in vec if i is not None and e and all(x is not None and np.isfinite(x) for x in e)]
    want = {}
    for q, e in ok:
        if q % 100 == 0:
            sc = sorted((-max(-(2**63), min(2**63 - 1, sum(a * b for a, b in zip(e, f, strict=True)))), i) for i, f in ok if i != q and len(f) == len(e))[:10]
            want[q] = [(i, -s) for s, i in sc]
    assert dict(got) == {q: v for q, v in want.items() if v}


def test_top_k_of_nothing(spark):
    assert topk.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>, label int"), F.lit(True)).count() == 0


def test_embedding_near_dedup(spark):
    rng = np.random.default_rng(5)
    centre = rng.standard_normal((12, 16))
    vec = [(i, [float(x) for x in (centre[i % 12] + rng.standard_normal(16) * rng.choice([0.0, 0.05, 0.3])).astype(np.float32)], int(i % 3)) for i in range(300)]
    vec += [(400, None, 0), (401, [0.0] * 16, 0), (402, vec[0][1], None), (403, vec[0][1], 0), (404, [*vec[0][1][:15], None], 0), (405, [1.0, 2.0], 0), (None, vec[0][1], 0), (0, vec[0][1], 0)]
    df = spark.createDataFrame(vec, "vec_id long, embedding array<float>, label int").withColumns({"rep": F.lit(1), "component_id": F.lit("c")})
    got = Counter(tuple(r) for r in embeddings.near_duplicates(df, recall=0.99999).select("vec_id", "n_links", "component_id", "kept").collect())
    ok = [v[0] is not None and v[2] is not None and v[1] is not None and all(x is not None for x in v[1]) and any(v[1]) for v in vec]
    n, root = [0] * len(vec), list(range(len(vec)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(vec)):
        for j in range(i):
            if ok[i] and ok[j] and vec[i][2] == vec[j][2] and len(vec[i][1]) == len(vec[j][1]):
                a, b = np.array(vec[i][1]), np.array(vec[j][1])
                if a @ b / np.sqrt((a @ a) * (b @ b)) >= 0.93:
                    n[i] += 1
                    n[j] += 1
                    root[find(i)] = find(j)
    least = {}
    for i, v in enumerate(vec):
        if ok[i]:
            least[find(i)] = min(least.get(find(i), 1 << 60), v[0])
    want = Counter((v[0], n[i], least[find(i)] if ok[i] else v[0], (v[0] == least[find(i)]) if ok[i] else True) for i, v in enumerate(vec))
    assert got == want


@pytest.mark.parametrize("stretch", [1024, 8])
def test_alike_joins_all_that_may_be_near(monkeypatch, stretch):
    """Worked through in stretches, what is joined never falls short of all pairs within the bound."""
    monkeypatch.setattr(embeddings, "STRETCH", stretch)
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**63, (6, 4), dtype=np.uint64)
    bits = base[rng.integers(6, size=120)]
    for _ in range(25):
        row = rng.integers(120, size=60)
        bits[row, rng.integers(4, size=60)] ^= np.uint64(1) << rng.integers(0, 63, 60).astype(np.uint64)
    node, root = embeddings.alike(bits, 20, np.zeros(120, np.int64))
    got = dict(zip(node.tolist(), root.tolist(), strict=True))
    want = embeddings.differing(bits, bits) <= 20
    for i, j in zip(*np.nonzero(np.triu(want, 1)), strict=True):
        assert got[int(i)] == got[int(j)]
    if stretch == 1024:
        assert embeddings.forest(*np.nonzero(np.triu(want, 1)), 120).tolist() == [got.get(i, i) for i in range(120)]


def test_large_groups_and_crowded_buckets(spark, monkeypatch):
    """Blocks that meet in pairs and rows joined before the shuffle change no link."""
    rng = np.random.default_rng(8)
    centre = rng.standard_normal((3, 16))
    vec = [(i, [float(x) for x in (centre[i % 3] + rng.standard_normal(16) * 0.12).astype(np.float32)], 0) for i in range(240)]
    df = spark.createDataFrame(vec, "vec_id long, embedding array<float>, label int").repartition(2)
    get = lambda: {r["vec_id"]: tuple(r) for r in embeddings.near_duplicates(df, recall=0.99999).collect()}
    want = get()
    v = np.array([x[1] for x in vec])
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    assert [want[i][1] for i in range(240)] == ((u @ u.T >= 0.93).sum(1) - 1).tolist()
    monkeypatch.setattr(embeddings, "SUB", 32)
    monkeypatch.setattr(embeddings, "CROWDED", 8)
    monkeypatch.setattr(embeddings, "STRETCH", 16)
    assert get() == want


def test_components_by_rounds_and_in_one_task(spark, monkeypatch):
    from coldstore.llm import components as co

    rng = np.random.default_rng(4)
    x, y = rng.integers(0, 400, 300), rng.integers(0, 400, 300)
    df = spark.createDataFrame([(int(a) - 50, int(b) - 50) for a, b in zip(x, y, strict=True)], "a long, b long").repartition(3)
    root = co.forest(x, y, 400)
    want = {i - 50: int(root[i]) - 50 for i in {*x[x != y].tolist(), *y[x != y].tolist()}}
    assert {r["node"]: r["component"] for r in co.components(df).collect()} == want
    monkeypatch.setattr(co, "SINGLE", 0)
    assert {r["node"]: r["component"] for r in co.components(df).collect()} == want
    assert co.components(df.where("a > 1000")).count() == 0


def test_embedding_recall_on_the_table(spark, data):
    """Links found against all pairs of equal label."""
    rows = spark.read.parquet(f"{data}/embeddings.parquet").collect()
    v, label = np.array([r["embedding"] for r in rows], float), np.array([r["label"] for r in rows])
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    close = (u @ u.T >= 0.93) & (label[:, None] == label[None, :])
    truth = close.sum() - len(rows)
    found = embeddings.op10_embedding_near_dedup(spark, data).agg(F.sum("n_links")).first()[0]
    assert found <= truth and found >= 0.9 * truth


def test_substring_dedup(docs, rows):
    window = 20
    first = {}
    for r in rows:
        w = WORD.findall(r[1] or "")
        for k in range(len(w) - window + 1):
            if r[0] is not None:
                t = tuple(w[k : k + window])
                first[t] = min(first.get(t, r[0]), r[0])
    want = Counter()
    for r in rows:
        w = WORD.findall(r[1] or "")
        g = [False] * len(w)
        for k in range(len(w) - window + 1):
            if r[0] is not None and first[tuple(w[k : k + window])] < r[0]:
                g[k : k + window] = [True] * window
        want[r[0], len(w), sum(g), " ".join(x for x, y in zip(w, g, strict=True) if not y)] += 1
    got = Counter((r["doc_id"], r["n_words"], r["n_removed"], r["kept"]) for r in substring.substring_dedup(docs, window, 6).collect())
    assert got == want and sum(k[2] for k in want) > 0


def test_count_min_loses_no_window(spark, monkeypatch):
    """A sketch far too small, ranges in other numbers, frequent anchors in parts and joins by shuffle change nothing."""
    df = spark.createDataFrame([(r[0], r[1]) for r in corpus(4)], "doc_id long, text string")
    get = lambda: Counter(tuple(r) for r in substring.substring_dedup(df, 12, 5).select("doc_id", "n_removed", "kept").collect())
    a = get()
    monkeypatch.setattr(substring, "FREQUENT", 2)
    monkeypatch.setattr(substring, "GATHER", 40)
    monkeypatch.setattr(substring, "PIECE", 400)
    monkeypatch.setattr(substring, "BROADCAST_BYTES", 0)
    assert a == get()
    monkeypatch.setattr(substring.Shape, "cells_of", lambda self, x: [np.zeros(len(x), np.int32)] * 2)
    assert a == get()


def test_sketch_bounds_counts_from_above(spark, monkeypatch):
    """Every anchor of two documents is answered, and an estimate is never below the count."""
    rows = [(r[0], r[1]) for r in corpus(5) if r[0] is not None]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    keyed = df.select("text", "doc_id", F.xxhash64("text").alias("row_key"))
    halves, _ = substring.repeating_anchors(keyed, substring.Shape(20_000, 4), 12, 5)
    monkeypatch.setattr(substring, "BROADCAST_BYTES", 0)
    found, _ = substring.repeating_anchors(keyed, substring.Shape(20_000, 4), 12, 5)
    got = defaultdict(set)
    for r in found.collect():
        for x in r["anchors"]:
            for a in np.frombuffer(x, np.uint64).tolist():
                got[a].add((r["doc_id"], r["row_key"]))
    import pyarrow as pa

    where = defaultdict(set)
    for r in keyed.collect():
        _, anchor = substring.anchors(pa.array([r["text"]], pa.string()), 12, 5)
        for a in anchor.tolist():
            where[a].add((r["doc_id"], r["row_key"]))
    assert any(len(v) > 1 for v in where.values()) and {a & 0xFFFFFFFF for a in got} == set(halves.tolist())
    assert all(got[a] == v for a, v in where.items() if len(v) > 1)
    assert sum(len(v) == 1 and bool(got[a]) for a, v in where.items()) < 0.2 * len(where)


def test_word_checks_tell_words_apart():
    from coldstore.llm.text import word_checks

    words = [w.encode() for w in ["a", "b", "ab", "ba", "aaaaaaaa", "aaaaaaaaa", "aaaaaaaab", "b" * 17, "b" * 16, "a\x00", "a\x00\x00", "x" * 8 + "y" * 8, "y" * 8 + "x" * 8]]
    data, end = np.frombuffer(b"".join(words), np.uint8), np.cumsum([len(w) for w in words])
    got = word_checks(data, end - [len(w) for w in words], end)
    assert len(set(got.tolist())) == len(words) and got[0] == word_checks(np.frombuffer(b"zza", np.uint8), np.array([2]), np.array([3]))[0]


def test_bpe_equals_tiktoken(docs, rows):
    import base64

    from coldstore import _tokenizer_assets as P
    import tiktoken

    path = P.path("byte_bpe_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    out = bpe.round_trip(docs, path, P.PATTERN).collect()
    want = Counter((r[0], np.array(enc.encode_ordinary(r[1] or ""), "<u4").tobytes(), (r[1] or "").encode()) for r in rows)
    assert Counter((r["doc_id"], bytes(r["ids"]), bytes(r["decoded"])) for r in out) == want
    apart = bpe.decode(bpe.encode(docs, path, P.PATTERN), path, P.PATTERN)
    assert Counter(bytes(r["decoded"]) for r in apart.collect()) == Counter((r[1] or "").encode() for r in rows)
    c = bpe.codec(path, P.PATTERN)
    rng = random.Random(2)
    odd = ["".join(rng.choice(" \n\t  ab1.'é日\x1c\x85́") for _ in range(rng.randint(1, 40))) for _ in range(3000)] + ["a" * 30000, "ab" * 9000]
    import pyarrow as pa

    from coldstore.llm.text import token_lists

    ids, count = token_lists(pa.array(odd), c.segments)
    for o, g in zip(odd, np.split(ids, np.cumsum(count)[:-1]), strict=True):
        assert g.tolist() == enc.encode_ordinary(o)


def test_rank_queue():
    rng, q, held = random.Random(0), bpe.RankQueue(50_000), []
    for _ in range(3000):
        if held and rng.random() < 0.45:
            held.sort()
            assert q.pop() == held.pop(0)
        else:
            x = (rng.randrange(50_000), rng.randrange(100))
            held.append(x)
            q.push(*x)
    held.sort()
    while held:
        assert q.pop() == held.pop(0)
    assert q.pop() is None


@pytest.mark.parametrize("mode", ["byte", "bit"])
def test_token_planes(spark, docs, rows, mode):
    from coldstore import _tokenizer_assets as P
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    folder = scratch_path(spark, "planes")
    manifest = planes.write_token_files(docs, P.path("word_bpe_49k.json"), 1, folder, mode, 256, 3)
    got = planes.read_token_files(spark, folder, manifest).orderBy("start").collect()
    order = sorted(((r[0], r[1]) for r in rows), key=lambda t: (t[0] is not None, t[0] or 0, t[1] is not None, (t[1] or "").encode()))
    at = 0
    for r, (doc, text) in zip(got, order, strict=True):
        ids = np.array([*tok.encode(text or "", add_special_tokens=False).ids, 1], "<u4").tobytes()
        assert (r["doc_id"], r["start"], bytes(r["ids"])) == (doc, at, ids)
        at += len(ids) // 4


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_added_tokens_and_other_tokenizers(name):
    """Texts with added tokens, and all texts of a tokenizer that the cutting rule does not fit, have the library's ids."""
    from coldstore import _tokenizer_assets as P
    import pyarrow as pa

    from coldstore.llm.text import token_lists

    tok = planes.WordTokenizer(P.path(name))
    assert tok.fits == (name == "word_bpe_49k.json") and "<|endoftext|>" in tok.raw
    rng = random.Random(3)
    bits = ["<|endoftext|>", "<|startoftext|>", "<|ENDOFTEXT|>", " ", "\n", "a", "Bc", "'s", "é", "日", "1", "<|", "|>", "\t", "\u0301", "."]
    odd = ["end <|endoftext|> go", "<|startoftext|>", "<|endoftext|>" * 3] + ["".join(rng.choice(bits) for _ in range(rng.randint(0, 14))) for _ in range(3000)]
    ids, count = token_lists(pa.array(odd), tok.encode, tok.whole(pa.array(odd)))
    want = [e.ids for e in tok.tok.encode_batch(odd, add_special_tokens=False)]
    assert [x.tolist() for x in np.split(ids, np.cumsum(count)[:-1])] == want


@pytest.mark.parametrize("mode", ["byte", "bit"])
def test_plane_files_hold_any_ids(mode):
    import io

    class File(io.BytesIO):
        def size(self):
            return len(self.getvalue())

    rng, f = np.random.default_rng(1), File()
    w = planes.Writer(f, mode, 100)
    docs = [rng.integers(0, 2**k, rng.integers(0, 400), dtype=np.uint32) for k in range(1, 33)]
    for i, d in enumerate(docs):
        w.add(i if i else None, d)
    w.close()
    r = planes.Reader(f)
    assert w.n_docs == len(docs) and all(np.array_equal(r.ids(s, n), docs[0 if i == planes.NULL_ID else i]) for i, s, n in r.docs.tolist())
    whole = np.concatenate(docs)
    for s in range(0, len(whole), 777):
        assert np.array_equal(r.ids(s, 333), whole[s : s + 333])


def test_mixing(docs, rows):
    out = mixing.mix_sources(docs).collect()
    sizes, taken, target = Counter(), Counter(), {}
    for r in out:
        s = r["pattern"][0]
        sizes[s] += r["size"]
        taken[s] += r["taken"]
        target[s] = r["target"]
        assert 0 <= r["taken"] <= 2 * r["size"] and r["taken"] in (0, r["size"], 2 * r["size"])
    assert len(out) == len(rows) and sizes == Counter({s: sum(len(WORD.findall(r[1] or "")) for r in rows if r[3] == s) for s in {r[3] for r in rows}})
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    want = mixing.fill_targets([sizes[s] for s in names], [(5, 2, 1)[i % 3] for i in range(len(names))])
    assert [target[s] for s in names] == want and sum(want) == pytest.approx(1.5 * sum(sizes.values()))
    for r in out:
        assert r["source_size"] == sizes[r["pattern"][0]]
    biggest = max(r["size"] for r in out)
    assert all(abs(taken[s] - target[s]) <= biggest for s in names)
    assert Counter((r["doc_id"], r["taken"]) for r in mixing.mix_sources(docs.repartition(5)).collect()) == Counter((r["doc_id"], r["taken"]) for r in out)


def test_every_mix_goes_through_the_flow(docs, monkeypatch):
    """Disjoint sources too: what the flow sends is what is taken."""
    seen = []

    def flow(patterns, quotas, most):
        seen.append((patterns, quotas))
        return [[0] * len(quotas) for _ in patterns]

    monkeypatch.setattr(mixing, "cheapest_flow", flow)
    assert sum(r["taken"] for r in mixing.mix_sources(docs).collect()) == 0 and len(seen) == 1
    assert mixing.mixed_documents(docs).count() == 0 and len(seen) == 2
    assert all(len(members) == 1 for members, _ in seen[0][0])


def test_mixed_documents_decide_row_by_row(docs, rows):
    """Copies of rows that share a doc_id are their own, and clashing columns travel along."""
    clash = docs.withColumns({"o": F.lit(1), "p": F.lit("x"), "whole": F.lit(2), "times": F.lit(3), "row": F.lit(4), "__id": F.lit(5)})
    out = mixing.mixed_documents(clash)
    assert out.columns == clash.columns
    key = lambda r: (r["doc_id"], r["text"], r["source"])
    got = Counter(key(r) for r in out.collect())
    plan = mixing.mix_sources(docs.withColumn("doc_id", F.col("doc_id")), seed=9)
    assert sum(got.values()) == plan.agg(F.sum("copies")).first()[0]
    assert set(got) <= {(r[0], r[1], r[3]) for r in rows}


def test_targets_by_hand():
    assert mixing.fill_targets([100, 100, 100], [5, 2, 1]) == pytest.approx([200.0, 500 / 3, 250 / 3])
    assert mixing.fill_targets([10, 1000], [5, 2]) == [20.0, 1495.0]
    assert mixing.fill_targets([], []) == [] and mixing.fill_targets([0, 0], [1, 1]) == [0.0, 0.0]


def flow_cost(patterns, sent, most):
    """Convex cost of a routing: words taken a first, second ... time at rising prices."""
    total = 0
    for (_, size), row in zip(patterns, sent, strict=True):
        left, r = sum(row), 0
        while left > 0:
            step = min(left, size)
            total += step * (r * r + r)
            left, r = left - step, r + 1
        assert r <= most
    return total


@pytest.mark.parametrize("seed", range(6))
def test_min_cost_flow_is_cheapest(seed):
    rng = random.Random(seed)
    patterns = [((0,), rng.randint(1, 4)), ((0, 1), rng.randint(1, 4)), ((1, 2), rng.randint(1, 4)), ((2,), rng.randint(1, 3))]
    quotas = [rng.randint(0, 5) for _ in range(3)]
    sent = mixing.cheapest_flow(patterns, quotas, 2)
    best = None
    import itertools

    caps = [2 * s for _, s in patterns]
    for a, b0, b1, c1, c2, d in itertools.product(range(caps[0] + 1), range(caps[1] + 1), range(caps[1] + 1), range(caps[2] + 1), range(caps[2] + 1), range(caps[3] + 1)):
        if b0 + b1 > caps[1] or c1 + c2 > caps[2] or a + b0 > quotas[0] or b1 + c1 > quotas[1] or c2 + d > quotas[2]:
            continue
        rows = [[a, 0, 0], [b0, b1, 0], [0, c1, c2], [0, 0, d]]
        key = (-(a + b0 + b1 + c1 + c2 + d), flow_cost(patterns, rows, 2))
        best = key if best is None or key < best else best
    assert (-sum(map(sum, sent)), flow_cost(patterns, sent, 2)) == best


def test_overlapping_sources(docs, rows):
    """Each pattern is taken as often as a cheapest flow, found by trying all, sends through it (to within one document)."""
    member = F.when(F.col("doc_id") % 3 == 0, F.array(F.lit("a"), F.lit("b"))).when(F.col("doc_id") % 3 == 1, F.array(F.lit("a"))).otherwise(F.array(F.lit("b")))
    out = mixing.mix_sources(docs, membership=member).collect()
    assert all(r["taken"] <= 2 * r["size"] for r in out) and sum(r["taken"] for r in out) > 0
    words, taken = Counter(), Counter()
    for r in out:
        words[tuple(r["pattern"])] += r["size"]
        taken[tuple(r["pattern"])] += r["taken"]
    total = [sum(n for p, n in words.items() if s in p) for s in "ab"]
    want = [round(x) for x in mixing.fill_targets(total, [5, 2])]
    patterns = [(("a",), "a"), (("b",), "b"), (("a", "b"), "ab")]
    best = None
    step = max(1, sum(words.values()) // 60)
    for both in range(0, 2 * words["a", "b"] + 1, step):
        for part in range(0, both + 1, step):  # of the shared words, how many go to a
            a, b = min(2 * words[("a",)], max(0, want[0] - part)), min(2 * words[("b",)], max(0, want[1] - (both - part)))
            got = [min(want[0], a + part), min(want[1], b + both - part)]
            over = sum(2 * max(0, x - words[p]) for x, (p, _) in zip((a, b, both), patterns, strict=True))
            key = (-sum(got), over)
            best = key if best is None or key < best else best
    paid = sum(2 * max(0, taken[p] - words[p]) for p, _ in patterns)
    big = max(r["size"] for r in out)
    assert abs(sum(taken.values()) + best[0]) <= 3 * big + step and paid <= best[1] + 6 * big + 4 * step


def slopes(loss, params, grads, rng):
    """Largest gap between gradients and differences of the loss, over a few weights of each kind."""
    worst = 0.0
    for k, g in grads.items():
        for _ in range(6):
            at = tuple(rng.integers(0, n) for n in params[k].shape)
            keep, step = params[k][at], 1e-5
            params[k][at] = keep + step
            up = loss()
            params[k][at] = keep - step
            worst = max(worst, abs((up - loss()) / (2 * step) - g[at]))
            params[k][at] = keep
    return worst


def test_byte_network_against_a_plain_one():
    """Scores as loops compute them, and gradients as differences of the loss."""
    rng = np.random.default_rng(0)
    net = language.ByteConv(3)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    w, y = rng.integers(0, 256, (4, 16), dtype=np.uint8), np.array([0, 2, 1, 0])
    got = net.probabilities(w)
    for row, have in zip(w, got, strict=True):
        x, tops, at = net.p["emb"][row].reshape(8, -1), [], 0
        for s in language.SPANS:
            z = [sum(x[i + j] @ net.p["conv"][:, at + j * language.FILTERS : at + (j + 1) * language.FILTERS] for j in range(s)) for i in range(8 - s + 1)]
            tops.append(np.max(z, axis=0))
            at += s * language.FILTERS
        z = np.maximum(np.concatenate(tops) + net.p["fb"], 0) @ net.p["out"] + net.p["bias"]
        assert np.allclose(have, np.exp(z) / np.exp(z).sum())
    loss = lambda: -np.log(net.probabilities(w)[np.arange(4), y]).mean()
    assert slopes(loss, net.p, net.gradients(w, y), rng) < 1e-6


def test_attention_bag_against_a_plain_one():
    rng = np.random.default_rng(1)
    net = quality.AttentionBag(7)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    x, count, y = rng.standard_normal((9, 7)), np.array([2, 4, 3]), np.array([1.0, 0.0, 1.0])
    first = np.cumsum(count) - count
    got, _ = net.forward(x, first, count)
    for f, n, have in zip(first, count, got, strict=True):
        h = np.tanh(x[f : f + n] @ net.p["enc"] + net.p["eb"])
        a = np.exp((np.tanh(h @ net.p["v"]) / (1 + np.exp(-(h @ net.p["u"])))) @ net.p["w"])
        assert have == pytest.approx(1 / (1 + np.exp(-((a / a.sum()) @ h @ net.p["c"] + net.p["d"][0]))))
    loss = lambda: -(y * np.log(s := net.forward(x, first, count)[0]) + (1 - y) * np.log(1 - s)).mean()
    grads = net.gradients(x, first, count, y, np.ones(3))
    grads["enc"] = grads["enc"] - 1e-4 * net.p["enc"]
    assert slopes(loss, net.p, grads, rng) < 1e-5


def test_sample_passes_are_the_same_from_memory_and_from_the_folder(spark, docs, monkeypatch):
    """Every window of every sampled text, in the same order either way."""
    from coldstore.llm import learning

    keys = docs.where("lang IS NOT NULL").select("doc_id", "lang")
    make = lambda: learning.Sample(docs.where("text IS NOT NULL"), learning.sampled_ids(keys, 30, 4), "lang", 16, 30, 4)
    seen = lambda s: [(i, m.tobytes()) for b in s.passes(8, 6, 1) for i, m in b]
    a = make()
    want = seen(a)
    monkeypatch.setattr(learning, "HELD_BYTES", 0)
    b = make()
    assert a.held is not None and b.held is None and len(a) == len(b) <= 30 and seen(b) == want
    texts = {r["doc_id"]: r["text"] for r in docs.where("text IS NOT NULL").collect() if r["doc_id"] not in (None, 3, 5)}
    assert all(m.rstrip(b"\0") == texts[a.keys[i][0]].encode() for i, m in want if a.keys[i][0] in texts)


def test_language_id(spark, data):
    out = language.op4_language_id(spark, data).join(spark.read.parquet(f"{data}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in out]) >= 0.95 and all(0 <= r["score"] <= 1 for r in out)


def test_language_id_of_odd_texts(docs, rows, none):
    langs, model = language.train(docs, 50)
    got = language.identify(docs, langs, model).collect()
    assert len(got) == len(rows) and langs == ["de", "en"]
    want = Counter((r[0], bool(re.search(r"[^\W\d_]", r[1] or ""))) for r in rows)
    assert Counter((r["doc_id"], r["lang_pred"] != "und") for r in got) == want
    for r in got:
        assert r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
    assert language.identify(none, langs, model).count() == 0
    assert language.train(none) == ([], None)
    assert {r["lang_pred"] for r in language.identify(docs, [], None).collect()} == {"und"}


def test_models_learn_from_seen_rows_only(spark, data):
    """Other languages and labels on held-out rows change no prediction."""
    d, l = spark.read.parquet(f"{data}/documents.parquet"), spark.read.parquet(f"{data}/labels.parquet")
    from coldstore.llm.learning import held_out

    def predictions(d, l):
        a = {r["doc_id"]: r["lang_pred"] for r in language.identify(d, *language.train(d, 60)).collect()}
        b = {r["doc_id"]: round(r["score"], 6) for r in quality.score(d, quality.train(d, l, 60)).collect()}
        return a, b

    changed = d.withColumn("lang", F.when(held_out(), F.lit("zz")).otherwise(F.col("lang"))).withColumn("source", F.lit("other"))
    assert predictions(d, l) == predictions(changed, l.withColumn("quality", F.when(held_out(), 1 - F.col("quality")).otherwise(F.col("quality"))))


def test_quality(spark):
    d = "/root/testdata/sf0.01"
    out = quality.op7_quality_classifier(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("held_out").collect()
    good = [r["predicted"] for r in out if r["quality"] == 1]
    bad = [r["predicted"] for r in out if r["quality"] == 0]
    assert np.mean(good) >= 0.97 and np.mean(bad) <= 0.2


def test_quality_of_odd_texts(spark, docs, rows, none):
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(40)] + [(None, 1, 0), (1, None, 0), (2, 0, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    model = quality.train(docs, labels, 30)
    got = quality.score(docs, model).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in got)
    assert quality.score(none, model).count() == 0 and quality.train(docs, labels.limit(0)) is None
    kept = quality.accepted(docs, model)
    assert kept.columns == docs.columns and kept.count() == sum(r["predicted"] for r in got)


def test_empty_tables(none):
    from coldstore import _tokenizer_assets as P

    assert jaccard.jaccard_join(none).count() == 0
    assert lines.line_dedup(none).count() == 0
    assert substring.substring_dedup(none).count() == 0
    assert mixing.mix_sources(none).count() == 0
    assert bpe.round_trip(none, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).count() == 0
    folder = scratch_path(none.sparkSession, "planes")
    assert planes.read_token_files(none.sparkSession, folder, planes.write_token_files(none, P.path("word_bpe_49k.json"), 1, folder)).count() == 0
    v = none.sparkSession.createDataFrame([], "vec_id long, embedding array<float>, label int")
    assert embeddings.near_duplicates(v).count() == 0
    assert hashlib.sha256(b"").hexdigest().startswith("e3b0")


def test_blocks_of_near_copies_travel_packed():
    """A block comes back as it was, and takes a fraction of its sets where these are near copies."""
    import numpy as np

    from coldstore.llm import jaccard

    rng = np.random.default_rng(3)
    base = np.unique(rng.integers(0, 2**63, 400, dtype=np.uint64))
    near = [np.sort(rng.choice(base, 380, replace=False)) for _ in range(500)]
    apart = [np.unique(rng.integers(0, 2**64, n, dtype=np.uint64)) for n in (1, 7, 300)]
    for sets in (near, apart, near + apart, apart[:1]):
        names, copies = rng.integers(-(2**63), 2**63, len(sets)), rng.integers(1, 9, len(sets))
        data = jaccard.packed_block(names, copies, [x.tobytes() for x in sets])
        n, c, back = jaccard.unpacked_block(data)
        assert (n == names).all() and (c == copies).all() and len(back) == len(sets)
        assert all((x == y).all() for x, y in zip(back, sets, strict=True))
    assert len(jaccard.packed_block(np.arange(500), np.ones(500), [x.tobytes() for x in near])) < sum(map(len, near))  # by elements: an eighth
