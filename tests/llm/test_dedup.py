"""Line dedup, SimHash and embeddings against brute force; components against union-find."""

import math
import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F
from tests.llm.conftest import ROWS

from grovewalk.llm import embedding_tiles, line_dedup, simhash_gray
from grovewalk.llm.components import components


def union(pairs, items):
    up = {i: i for i in items}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {i: find(i) for i in items}


@pytest.mark.parametrize("shape", ["chain", "star", "random", "none"])
def test_components(spark, shape):
    rng = random.Random(1)
    pairs = {"chain": [(i, i + 1) for i in range(70)], "star": [(500, i) for i in range(60)], "random": [(rng.randrange(200), rng.randrange(200)) for _ in range(130)], "none": []}[shape]
    df = spark.createDataFrame([*pairs, (7, 7), (None, 3)], "a long, b long")
    got = {r["node"]: r["component"] for r in components(df).collect()}
    want = union(pairs, {x for p in pairs for x in p})
    assert got == {k: v for k, v in want.items() if k != v}


def brute_fingerprint(text):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").encode().split()
    shingles = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) >= 3 else [b" ".join(words)] if words else []
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_fingerprints():
    for r in ROWS:
        assert simhash_gray.fingerprint(r[1]) == brute_fingerprint(r[1])


def near_copies(rng, n, copies, bits):
    base = rng.integers(0, 2**64, n, dtype=np.uint64)
    return np.unique(np.concatenate([base ^ sum(np.uint64(1) << rng.integers(0, 64, n, dtype=np.uint64) for _ in range(bits)) for _ in range(copies)]))


def test_gray_tree_finds_all_pairs():
    fp = near_copies(np.random.default_rng(2), 40, 12, 2)
    for d in (0, 1, 3, 6):
        for leading in (64, d // 2):
            tree = simhash_gray.GrayTree(fp)
            q, r = tree.search(fp, d, leading)
            apart = fp[:, None] ^ fp[None, :]
            want = (np.bitwise_count(apart) <= d) & (np.bitwise_count(apart >> np.uint64(32)) <= leading)
            assert set(zip(q.tolist(), r.tolist())) == set(zip(*(x.tolist() for x in np.nonzero(want))))
    assert len(simhash_gray.GrayTree(fp[:1]).search(fp[:0], 3)[0]) == 0


def test_gray_tree_leaves_whole_groups():
    """On the fingerprints of 10,000 documents the upper levels leave most of what hangs below them."""
    import pyarrow.parquet as pq

    texts = pq.read_table("/root/testdata/sf0.1/documents.parquet", columns=["text"]).column(0).to_pylist()
    fp = np.unique(np.array([simhash_gray.fingerprint(t) for t in texts[::2]], np.uint64))
    tree = simhash_gray.GrayTree(fp)
    tree.search(fp, 3, 1)
    assert len(tree.levels) >= 5 and sum(tree.left[1:] > 0) >= 3
    # compared with fingerprints: a small share of all pairs, the rest was left with some node above
    assert tree.met[0] < 0.05 * len(fp) ** 2 and tree.left[1] > tree.met[1] / 2


@pytest.mark.parametrize("block", [3, 20, 8192])
def test_links_join_what_is_near(spark, block):
    """With one block, and with many, in several levels of nodes."""
    fps = sorted({0, *near_copies(np.random.default_rng(block), 12, 14, 2).tolist()})
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    df = spark.createDataFrame([(f,) for f in signed], "fp long").repartition(3)
    for d in (3, 5):
        edges = [tuple(r) for r in simhash_gray.fingerprint_links(df, d, block).collect()]
        near = [(a, b) for a, x in zip(signed, fps) for b, y in zip(signed, fps) if a < b and (x ^ y).bit_count() <= d]
        assert union(edges, signed) == union(near, signed)
        assert {(min(e), max(e)) for e in edges} <= {(a, b) for a in signed for b in signed if a < b}
    assert simhash_gray.fingerprint_links(df.where("false")).count() == 0


def test_descent_leaves_most_pairs_of_blocks(spark):
    fps = np.random.default_rng(3).integers(0, 2**63, 20_000)
    df = spark.createDataFrame([(int(f),) for f in fps], "fp long")
    turned = df.withColumn("o", F.lit(0)).withColumn("rank", simhash_gray._rank(F.col("fp"))).repartitionByRange(4, "o", "rank").sortWithinPartitions("o", "rank").select("o", "fp")
    blocks = turned.mapInArrow(simhash_gray._blocks(50), "o int, place long, same long, pattern long, held binary").drop("held").cache()
    n, pairs = blocks.count(), simhash_gray.near_blocks(blocks).count()
    assert n >= 400 and pairs < 16 * n  # about log2 of the blocks each, not all of them


def test_op9_on_odd_rows(odd, none, docs):
    for df in (odd, docs):
        rows = [(r["doc_id"], r["text"]) for r in df.collect()]
        fp = {t: brute_fingerprint(t) for _, t in rows}
        near = [(a, b) for a in set(fp.values()) for b in set(fp.values()) if (a ^ b).bit_count() <= 3]
        group = union(near, set(fp.values()))
        least = {}
        for i, t in rows:
            if i is not None:
                least[group[fp[t]]] = min(i, least.get(group[fp[t]], i))
        want = sorted((-1 if i is None else i, f"{fp[t]:016x}", least.get(group[fp[t]], -1)) for i, t in rows)
        got = simhash_gray.simhash_groups(df).select(F.coalesce("doc_id", F.lit(-1)), simhash_gray.hex_fingerprint(F.col("fp")), F.coalesce("component_id", F.lit(-1)))
        assert sorted(map(tuple, got.collect())) == want
        kept = simhash_gray.one_of_each(df)
        assert kept.columns == df.columns and kept.count() == len({group[fp[t]] for _, t in rows})
        assert {r["doc_id"] for r in kept.collect()} == {least.get(group[fp[t]]) for _, t in rows}
    assert simhash_gray.simhash_groups(none).count() == 0 and simhash_gray.one_of_each(none).count() == 0


def brute_chunks(lines):
    """Runs that end where the hash of the last three lines says so, of two lines at least; of two that are not blank."""
    turn = lambda h, by: ((h << by) | (h >> (64 - by))) % 2**64
    out, start = [], 0
    for i in range(len(lines)):
        mixed = 0
        for back in range(min(3, i + 1)):
            mixed ^= turn(xxhash.xxh3_64_intdigest(lines[i - back]), back)
        if i + 1 == len(lines) or (i - start >= 1 and mixed * 0x9E3779B97F4A7C15 % 2**64 // 2**40 % 3 == 0):
            if sum(bool(x.strip()) for x in lines[start : i + 1]) > 1:
                out.append((start, i + 1))
            start = i + 1
    return out


def brute_passages(lines):
    """All shortest runs of over 50 words that begin, or end, at a line with words."""
    words, n = [len(x.split()) for x in lines], len(lines)
    total = np.r_[0, np.cumsum(words)]
    found = set()
    for k in range(n):
        if words[k]:
            end = int(np.searchsorted(total, total[k] + 50, "right"))  # the first place with over 50 words before it
            start = int(np.searchsorted(total, total[k + 1] - 50)) - 1  # the last place with over 50 words behind it
            found |= ({(k, end)} if end <= n else set()) | ({(start, k + 1)} if start >= 0 else set())
    return sorted(found)


def brute_lines(rows, passages=False):
    """(id, text) -> cleaned text, first places by id (null last), then row."""
    order = sorted({(i is None, i or 0, t) for i, t in rows if t is not None})
    gone = {k: set() for k in range(len(order))}
    for find in (brute_chunks, brute_passages)[: 1 + passages]:
        seen = {}
        for k, (_, _, t) in enumerate(order):
            lines = t.encode().split(b"\n")
            for a, b in find(lines):
                home, at = seen.setdefault(b"\n".join(lines[a:b]), (k, a))
                if (home, at) != (k, a) and (find is brute_chunks or home != k or a >= at + b - a):
                    gone[k].update(range(a, b))
    return {(None if none else i, t): "\n".join(x for n, x in enumerate(t.split("\n")) if n not in gone[k]) for k, (none, i, t) in enumerate(order)}


def test_chunks_follow_the_content():
    rng = random.Random(4)
    shared = [f"shared line {k} {rng.random()}".encode() for k in range(40)]
    a = [b"intro one", *shared, b"end"]
    b = [b"another", b"start", b"of three", *shared, b"tail"]
    bounds = lambda x: {b"\n".join(x[i:j]) for i, j, w in line_dedup.chunk_bounds(x) if w}
    common = bounds(a) & bounds(b)
    assert sum(c.count(b"\n") + 1 for c in common) >= 30
    assert line_dedup.chunk_bounds([]) == [] and line_dedup.chunk_bounds([b""]) == [(0, 1, False)]
    for _ in range(200):
        lines = [rng.choice([b"", b"x", b"y z", f"line {rng.randrange(6)}".encode()]) for _ in range(rng.randrange(30))]
        assert [(i, j) for i, j, w in line_dedup.chunk_bounds(lines) if w] == brute_chunks(lines)
        many = [b"w " * rng.randrange(40) for _ in range(rng.randrange(12))]
        assert line_dedup.passage_bounds(many) == brute_passages(many)
    # long texts too: one line more moves no boundary but those near it, however far the next ones are
    for lines in ([b"same"] * 3000, [f"{k % 7}".encode() for k in range(3000)], [rng.randbytes(9) for _ in range(3000)]):
        ends, moved = ({j - at for _, j, _ in line_dedup.chunk_bounds(x)} for at, x in ((0, lines), (1, [b"new", *lines])))
        assert len({e for e in ends ^ moved if e > 30}) <= 1


def test_op2_on_odd_rows(spark, odd, none, docs):
    long = "w " * 60
    more = spark.createDataFrame([(20, f"a\n{long}\nb"), (21, f"c\n{long}\nd"), (22, long), (23, "tail\n" + long)], "doc_id long, text string")
    for df, passages in ((odd, True), (docs, False), (docs, True), (more, True)):
        rows = [(r["doc_id"], r["text"]) for r in df.collect()]
        want = brute_lines(rows, passages)
        done = line_dedup.without_repeats(df, passages)
        got = [(r["doc_id"], r["text"]) for r in done.collect()]
        assert sorted(map(str, got)) == sorted(str((i, None if t is None else want[i, t])) for i, t in rows)
        assert set(done.columns) == {*df.columns, "n_lines", "n_removed_lines", "n_removed_chunks"}
        assert done.where("n_lines < n_removed_lines").count() == 0
    assert line_dedup.without_repeats(none).count() == 0
    own = odd.withColumn("n_lines", F.lit(777))
    assert line_dedup.without_repeats(own, counts=False).columns == own.columns and {r["n_lines"] for r in line_dedup.without_repeats(own, counts=False).collect()} == {777}
    kept = {r["doc_id"]: r["text"] for r in line_dedup.without_repeats(more, passages=True).collect()}
    assert kept == {20: f"a\n{long}\nb", 21: "c\nd", 22: "", 23: "tail"}


def test_op2_takes_passages_of_short_lines(spark, odd, none):
    """A run of lines of over 50 words goes whole from all places but the first, wherever chunks end."""
    rng, rows, want = random.Random(9), [], {}
    line = lambda n: " ".join(f"w{rng.randrange(10**9)}" for _ in range(n))
    for k, (n, words) in enumerate([(2, 30), (3, 20), (5, 14), (10, 8)] * 5):
        run = [line(words) for _ in range(n)]
        for i in (2 * k, 2 * k + 1):
            head, tail = [[line(rng.randrange(1, 12)) for _ in range(rng.randrange(1, 6))] for _ in range(2)]
            rows.append((i, "\n".join(head + run + tail)))
            want[i] = (rows[-1][1], 0, 0) if i % 2 == 0 else ("\n".join(head + tail), n, None)
    short = "\n".join(line(10) for _ in range(5))  # 50 words: not over
    rows += [(100, "p q r s t\n" + short), (101, short + "\nu v w x y")]
    got = {r["doc_id"]: r for r in line_dedup.without_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), passages=True).collect()}
    assert all(got[i]["text"] == t and got[i]["n_removed_lines"] == n for i, (t, n, _) in want.items())
    assert got[100]["text"] == rows[-2][1]
    same = line_dedup.without_repeats(spark.createDataFrame([(1, "\n".join(["two words"] * 100))], "doc_id long, text string"), passages=True).first()
    assert len(same["text"].split("\n")) >= 2  # a run does not repeat itself by overlapping
    assert line_dedup.without_repeats(odd, passages=True).count() == odd.count() and line_dedup.without_repeats(none, passages=True).count() == 0


def test_chunks_that_share_a_hash_are_compared_by_their_bytes(spark):
    rows = spark.createDataFrame([(b"1", "a\nb\nc\nd"), (b"2", "a\nb\nx\ny")], "key binary, c0 string")
    again = spark.createDataFrame([(b"1", 0, 2, False, 5, 5), (b"2", 0, 2, False, 5, 5), (b"1", 2, 4, False, 6, 6), (b"2", 2, 4, False, 6, 6), (b"1", 0, 4, True, 7, 7), (b"2", 0, 4, True, 7, 7)], "rk binary, start int, stop int, passage boolean, h1 long, h2 long")
    assert [tuple(r) for r in line_dedup.unlike(rows, "c0", again).collect()] == [(6, 6)]


def test_documents_are_shuffled_once_for_both_joins(spark, docs):
    conf = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.enabled": "false"}  # a plan that is fixed before it runs
    was = {k: spark.conf.get(k) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        plan = line_dedup.without_repeats(docs.select("doc_id", "text"), passages=True)._jdf.queryExecution().executedPlan().toString()
        assert plan.count("ReusedExchange") == 1
    finally:
        for k, v in was.items():
            spark.conf.set(k, v)


def test_passages_beside_chunks():
    rng = random.Random(10)
    for _ in range(300):
        ends = sorted(rng.sample(range(30), 6))
        cuts = [(a, b) for a, b in zip(ends, ends[1:]) if rng.random() < 0.5]
        runs = [(a, a + rng.randrange(1, 6)) for a in rng.sample(range(28), rng.randrange(6))]
        got = line_dedup.beside(cuts, runs)
        lines = [x for a, b in got for x in range(a, b)]
        assert lines == sorted({x for a, b in cuts + runs for x in range(a, b)}) and set(cuts) <= set(got)


def brute_vectors(rows, least):
    ok = {k: (label, np.array(v, float)) for k, (_, label, v) in enumerate(rows) if label is not None and v and None not in v and all(map(math.isfinite, v)) and any(v)}
    near = [(a, b) for a in ok for b in ok if a != b and ok[a][0] == ok[b][0] and len(ok[a][1]) == len(ok[b][1]) and ok[a][1] @ ok[b][1] / math.sqrt((ok[a][1] @ ok[a][1]) * (ok[b][1] @ ok[b][1])) >= least]
    up = union(near, range(len(rows)))
    least_id = {}
    for k, (i, _, _) in enumerate(rows):
        if i is not None:
            least_id[up[k]] = min(i, least_id.get(up[k], i))
    return sorted(str((i, sum(a == k for a, _ in near), least_id.get(up[k]), least_id.get(up[k]) == i)) for k, (i, _, _) in enumerate(rows))


@pytest.mark.parametrize("tile", [5, 1024])
def test_op10_against_brute_force(spark, tile, small):
    rng = np.random.default_rng(5)
    centre = rng.standard_normal((6, 40))
    rows = [(k, int(k % 3), [float(np.float32(x)) for x in centre[k % 6] + rng.standard_normal(40) * 0.2 * (k % 4)]) for k in range(90)]
    rows += [(100, None, rows[0][2]), (101, 0, None), (102, 0, []), (103, 0, [0.0] * 40), (104, 0, [float("nan"), *rows[0][2][1:]]), (105, 0, [None, *rows[0][2][1:]]), (106, 0, rows[0][2]), (106, 0, rows[0][2]), (None, 0, rows[0][2]), (None, 1, None), (107, 0, [1.0, 2.0]), (108, 0, [2.0, 4.0]), (109, 0, [float("inf")] * 40)]
    df = spark.createDataFrame([(*r, 1, "x") for r in rows], "vec_id long, label int, embedding array<float>, n long, raw string")
    got = sorted(str(tuple(r)) for r in embedding_tiles.embedding_groups(df, tile=tile).collect())
    assert got == brute_vectors(rows, 0.93)
    assert embedding_tiles.embedding_groups(df.where("false")).count() == 0


def test_bounds_never_lose_a_pair(monkeypatch):
    rng = np.random.default_rng(6)
    x = rng.standard_normal((300, 64)) * np.linspace(2, 0.1, 64)
    x[150:] = x[:150] + rng.standard_normal((150, 64)) * 0.25
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    rotation = embedding_tiles.Rotation([r.tobytes() for r in x])
    monkeypatch.setattr(embedding_tiles, "BLOCK", 20_000)
    for least in (0.2, 0.8, 0.93):
        found = [p for i, j in embedding_tiles.linked_pairs(x, x, rotation.turn(x), rotation.turn(x), least) for p in zip(i.tolist(), j.tolist())]
        assert len(found) == len(set(found)) and set(found) == set(zip(*(a.tolist() for a in np.nonzero(x @ x.T >= least))))


def test_tiles_grow_with_the_table_and_boxes_leave_pairs(spark):
    """Vectors along an arc: a tile is near its neighbours only, and the tiles stay of one size."""
    angle = np.linspace(0, 3, 1200)
    rows = [(k, 1, [float(np.cos(a)), float(np.sin(a)), 0.1, 0.0]) for k, a in enumerate(angle)]
    heads = {}
    for n in (300, 1200):
        df = spark.createDataFrame(rows[:: 1200 // n], "vec_id long, label int, embedding array<double>")
        raw = [np.array(r[2]).tobytes() for r in rows]
        rotation = embedding_tiles.Rotation(raw)
        laid = df.select("label", F.lit(4).alias("dim"), F.col("vec_id").alias("node"), F.lit(1).cast("long").alias("n"), "embedding").orderBy("node")
        laid = laid.repartitionByRange(1, "node").sortWithinPartitions("node")

        def pack(batches):
            import pyarrow as pa

            for b in batches:
                yield pa.RecordBatch.from_arrays([*b.columns[:4], pa.array([np.array(v).tobytes() for v in b.column(4).to_pylist()], pa.binary())], names=["label", "dim", "node", "n", "raw"])

        import pyarrow as pa

        packed = laid.mapInArrow(pack, "label int, dim int, node long, n long, raw binary")
        tiles = packed.mapInArrow(embedding_tiles._tiles(20, rotation, np.dtype(np.float64), pa.int32()), "label int, dim int, place long, nodes binary, many binary, raws binary, low array<double>, high array<double>").cache()
        heads[n] = (tiles.count(), embedding_tiles.near_tiles(tiles, 0.999).count())
    assert heads[300][0] == 15 and heads[1200][0] == 60
    assert heads[1200][1] < 5 * heads[1200][0]


def test_components_of_few_edges_take_no_rounds(spark, monkeypatch):
    """The driver contracts a small table itself, with the result of the rounds and a fraction of their jobs."""
    from grovewalk.llm import components as c

    edges = [(k, k + 1) for k in range(40)] + [(100, 90), (90, 95), (-5, 100), (7, 7), (None, 3), (200, 201), (201, 200)]
    df = spark.createDataFrame(edges, "a long, b long").repartition(3)
    found, rounds = [], []
    above = c._from_above
    monkeypatch.setattr(c, "_from_above", lambda e: rounds.append(1) or above(e))
    for n in (0, 100_000):
        monkeypatch.setattr(c, "AT_ONCE", n)
        rounds.clear()
        found.append((sorted(tuple(r) for r in c.components(df).collect()), len(rounds)))
    assert found[0][0] == found[1][0] == sorted([(k, 0) for k in range(1, 41)] + [(k, -5) for k in (90, 95, 100)] + [(201, 200)])
    assert found[0][1] > 2 and found[1][1] == 0
    assert c.components(df.where("a is null")).count() == 0
