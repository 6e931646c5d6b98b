"""Line, shingle and vector duplicates against brute force."""

import hashlib
import random
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from veridup.llm import common, line_runs, minhash, vector_join


def components(n, links):
    head = list(range(n))

    def find(x):
        while head[x] != x:
            head[x] = head[head[x]]
            x = head[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        head[max(a, b)] = min(a, b)
    return [find(k) for k in range(n)]


@pytest.mark.parametrize("shape", ["path", "star", "random", "none"])
def test_components(spark, shape):
    pick = random.Random(1)
    links = {"path": [(k, k + 1) for k in range(60)], "star": [(59, k) for k in range(59)], "random": [(pick.randrange(60), pick.randrange(60)) for _ in range(40)], "none": []}[shape]
    found = {r["node"]: r["component"] for r in common.connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    head = components(61, links)
    assert all(found.get(k, k) == head[k] for k in range(61))


BLANKS = "\t\n\x0b\x0c\r "


def brute_lines(rows, least=20, docs=3):
    low = -(2**63)
    where = defaultdict(set)

    def key(line):
        return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in line.strip(BLANKS))

    for i, t in rows:
        for line in (t or "").split("\n"):
            if len(key(line)) >= least:
                where[key(line)].add(low if i is None else i)
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if not (len(where.get(key(x), ())) >= docs and max(where[key(x)]) != (low if i is None else i))]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize(("frame", "batch"), [("docs", 20_000), ("docs", 7), ("clashing", 20)])
def test_lines(request, awkward, frame, batch):
    out = line_runs.drop_repeated_lines(request.getfixturevalue(frame), batch_documents=batch)
    count = F.col(out.columns[-1])
    digest = out.select("doc_id", count["n_lines"], count["n_dropped"], F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256))
    assert sorted(map(tuple, digest.collect()), key=str) == brute_lines(awkward)
    assert out.columns[:-1] == request.getfixturevalue(frame).columns


def test_levels_and_anti_join(spark):
    runs = line_runs.LineRuns(spark, buckets=4, fanout=2)
    batches = [spark.createDataFrame([(k % 4, k, 1, 10 * n + k) for k in range(n, n + 3)], "h1 long, h2 long, n_docs long, last_doc long") for n in range(5)]
    for n, b in enumerate(batches):
        assert {r["h2"] for r in runs.unseen(b).collect()} == set(range(n, n + 3)) - {k for m in range(n) for k in range(m, m + 3)}
        runs.add(b)
    assert len(runs.runs()) < len(batches) and len(runs.levels) > 1 and len(runs.repeats) > 1
    firsts = [r["h2"] for run in runs.runs() for r in run.collect()]
    assert sorted(firsts) == list(range(7))  # each key is in one run only
    for least in (1, 2, 3):
        want = {k: (sum(n <= k < n + 3 for n in range(5)), max(10 * n + k for n in range(5) if n <= k < n + 3)) for k in range(7)}
        assert {r["h2"]: (r["n_docs"], r["last_doc"]) for r in runs.frequent(least).collect()} == {k: v for k, v in want.items() if v[0] >= least}
    # The anti-join of a stored batch with the runs merges sorted buckets.
    stored = spark.table(runs._store(batches[0].repartition(4, "h1", "h2"))[0])
    for df in (runs.unseen(stored), runs.merged([run for level in runs.levels for run in level])):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in plan and "Exchange" not in plan and "Bucketed: true" in plan
    runs.clear()


def near_copies(words, n_groups=6, seed=3):
    """Documents with chains of edited copies, and pairs near the limit on either side."""
    pick = random.Random(seed)
    rows, k = [], 100
    for _ in range(n_groups):
        base = pick.choices(words, k=pick.randint(30, 200))
        for _ in range(pick.randint(1, 6)):
            rows.append((k, " ".join(base)))
            k += 1
            base = list(base)
            for _ in range(pick.randint(0, max(1, len(base) // 60))):
                base[pick.randrange(len(base))] = pick.choice(words)
    shared = pick.choices(words, k=60)
    rows += [(k + j, " ".join(shared + pick.choices(words, k=120))) for j in range(30)]  # a passage in common is no copy
    return rows


def shingle_set(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute_shingles(rows):
    sets = [shingle_set(t) for _, t in rows]
    links = [(i, j) for i in range(len(rows)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j])]
    head = components(len(rows), links)
    least = defaultdict(lambda: None)
    for k, h in enumerate(head):
        i = common.LOWEST if rows[k][0] is None else rows[k][0]
        least[h] = i if least[h] is None else min(least[h], i)
    return sorted((common.LOWEST if i is None else i, len(s), least[h], least[h] == (common.LOWEST if i is None else i)) for (i, _), s, h in zip(rows, sets, head))


@pytest.mark.parametrize("seed", [3, 4])
def test_minhash(spark, awkward, words, seed):
    rows = awkward + near_copies(words, seed=seed)
    df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, component int")
    found = minhash.near_duplicates(df).select("did", "n_shingles", "component", "kept")
    assert sorted(map(tuple, found.collect())) == brute_shingles(rows)


def test_minhash_large_group(spark, words):
    """A bucket of many copies that all differ makes candidates in proportion to its size, and one component."""
    pick = random.Random(9)
    base = pick.choices(words, k=150)
    rows = []
    for k in range(300):
        copy = list(base)
        copy[pick.randrange(150)] = f"x{k}"
        rows.append((k, " ".join(copy)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = minhash.near_duplicates(df).collect()
    assert {r["component"] for r in found} == {0} and sum(r["kept"] for r in found) == 1
    classes = minhash.sign(df).withColumn("label", F.col("did"))
    held = classes.join(minhash.shared_bands(classes), "did")
    assert minhash.neighbours(minhash.diagonal_rows(held)).count() <= 300 * minhash.BANDS * minhash.NEIGHBOURS
    one = held.withColumn("label", F.lit(0).cast("long"))
    assert minhash.table_keys(one).count() > 300 and minhash.cells_of(minhash.table_keys(one)).count() == 0  # buckets of one component cost nothing


@pytest.mark.parametrize(("spokes", "seed"), [(300, 21), (2000, 22)])
def test_minhash_star(spark, words, spokes, seed):
    """Copies that are each near one hub (similarity 0.76 to 0.79) and far from each other are one component."""
    pick = random.Random(seed)
    hub = [f"{pick.choice(words)}{k}" for k in range(200)]
    rows = [(0, " ".join(hub))]
    for k in range(1, spokes + 1):
        copy = list(hub)
        for at in pick.sample(range(4, 196, 6), 5):
            copy[at] = f"y{k}-{at}"
        rows.append((k, " ".join(copy)))
    sets = [shingle_set(t) for _, t in rows]
    near = [len(sets[0] & s) / len(sets[0] | s) for s in sets[1:]]
    assert 0.75 <= min(near) and max(near) <= 0.80
    found = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    # Two sets of similarity 0.76 share no table once in 70,000 pairs.
    assert {r["component"] for r in found} == {0}


def test_minhash_one_link_into_a_large_group(spark, words):
    """Documents like one member of a large group each, and like no other, are found however crowded the buckets are."""
    pick = random.Random(13)
    base = pick.choices(words, k=150)
    rows = []
    for k in range(400):
        copy = list(base)
        copy[pick.randrange(150)] = f"x{k}"
        rows.append((k, copy))
    for k in range(0, 400, 10):
        copy = list(rows[k][1])
        for at in pick.sample(range(2, 148, 7), 4):
            copy[at] = f"y{k}-{at}"
        rows.append((1000 + k, copy))
    rows = [(k, " ".join(t)) for k, t in rows]
    want = brute_shingles(rows)
    found = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(map(tuple, found.select("did", "n_shingles", "component", "kept").collect())) == want


@pytest.mark.parametrize("chunk", [4, 64, 10_000])
def test_every_pair_of_a_bucket_meets(spark, chunk):
    """In one cell and no other, unless both rows are of one component that fills chunks; cells stay small."""
    pick = random.Random(17)
    rows = [(key, 5, k * 100 + key, 10, pick.choice([7, 7, 7, 7, k * 100 + key])) for key, many in ((1, 3), (2, 300), (3, 1), (4, 40)) for k in range(1, many + 1)]
    rows += [(5, 5, k * 100 + 5, 10, 1) for k in range(50)]
    df = spark.createDataFrame(rows, "key long, place int, did long, n long, label long").repartition(5)
    met = {}
    for r in minhash.cells_of(df, chunk_rows=chunk).collect():
        met.setdefault((r["key"], r["i"], r["j"]), []).append((r["did"], r["chunk"]))
    label = {r[2]: r[4] for r in rows}
    found = sorted(tuple(sorted((a, b))) for (_, i, j), cell in met.items() for k, (a, ca) in enumerate(cell) for b, cb in cell[:k] if label[a] != label[b] and (i == j or ca != cb))
    assert found == sorted({tuple(sorted((a[2], b[2]))) for k, a in enumerate(rows) for b in rows[:k] if a[0] == b[0] and a[4] != b[4]})
    assert 5 not in {k for k, _, _ in met} and max(map(len, met.values())) <= 5 * chunk


def test_pairs_of_a_cell(spark, words):
    """Each pair is judged in the first table that it shares, in no other, and small chunks change nothing."""
    rows = near_copies(words, n_groups=8, seed=6)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    classes = minhash.sign(df).dropDuplicates(["set1", "set2"]).withColumn("label", F.col("did"))
    ready = common.written(classes.join(minhash.shared_bands(classes), "did"), "t")
    cells = minhash.cells_of(minhash.table_keys(ready)).join(ready.select("did", "label", F.col("n_shingles").alias("n"), "mins"), "did").select(minhash.ATTACHED)
    pairs = []
    for cell in minhash.each_cell(cells.orderBy("key", "i", "j", "label").toArrow().to_batches(max_chunksize=7)):
        did = cell.column("did").to_pylist()
        pairs += [tuple(sorted((did[a], did[b]))) for x, y in minhash.pairs_of(cell, minhash.BANDS) for a, b in zip(x, y)]
    assert pairs and len(pairs) == len(set(pairs))
    sets = {i: shingle_set(t) for i, t in rows}
    known = {r["did"] for r in ready.collect()}
    assert {(a, b) for a in known for b in known if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])} <= set(pairs)
    some, small = (sorted(map(tuple, common.connected_components(minhash.met(df, ready, **how)).collect())) for how in ({}, {"chunk_rows": 3, "chunk_shingles": 200}))
    assert some and some == small


def test_minhash_pairs_at_the_limit(spark, words):
    """Of pairs just above the limit hardly any is lost: the tables alone lose 2 in 100,000 at 0.75."""
    pick = random.Random(19)
    rows = []
    for k in range(3000):
        text = [f"{pick.choice(words)}{pick.randrange(100)}" for _ in range(40)]
        rows.append((2 * k, " ".join(text)))
        text[pick.randrange(4, 36)] = "other"
        rows.append((2 * k + 1, " ".join(text)))
    found = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"))
    assert 3000 - found.where("not kept").count() <= 1


def brute_vectors(rows, least=0.98):
    ok = []
    for vid, v, label in rows:
        good = label is not None and v is not None and all(x is not None and np.isfinite(x) for x in v) and any(v)
        ok.append(np.array(v, float) / np.sqrt(np.sum(np.array(v, float) ** 2)) if good else None)
    links = [(i, j) for i in range(len(rows)) for j in range(len(rows)) if i != j and ok[i] is not None and ok[j] is not None and rows[i][2] == rows[j][2] and len(ok[i]) == len(ok[j]) and ok[i] @ ok[j] >= least]
    head = components(len(rows), links)
    degree = defaultdict(int)
    for i, _ in links:
        degree[i] += 1
    ids = [common.LOWEST if r[0] is None else r[0] for r in rows]
    least_id = {h: min(ids[k] for k in range(len(rows)) if head[k] == h) for h in set(head)}
    return sorted((ids[k], degree[k], least_id[head[k]], least_id[head[k]] == ids[k]) for k in range(len(rows)))


@pytest.mark.parametrize(("per_pivot", "block"), [(2048, 2048), (20, 16)])
def test_vectors(spark, per_pivot, block):
    draw = np.random.default_rng(2)
    rows = []
    for k in range(150):
        v = draw.normal(size=8).astype(np.float32)
        rows.append((len(rows), v.tolist(), k % 2))
        for _ in range(int(draw.integers(0, 3))):
            rows.append((len(rows), (v + draw.normal(size=8) * 0.05).astype(np.float32).tolist(), k % 2))
    same = rows[0][1]
    rows += [(1000 + k, same, 0) for k in range(40)]
    rows += [(2000, None, 0), (2001, [], 0), (2002, [0.0] * 8, 0), (2003, [float("nan")] + [1.0] * 7, 0), (2004, [float("inf")] + [1.0] * 7, 1), (2005, [None] + [1.0] * 7, 1), (2006, same, None), (2007, same[:4], 0), (2008, same[:4], 0), (None, same, 0), (2009, same, 0), (2009, same, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("cell", F.lit(1))
    found = vector_join.near_vectors(df, per_pivot=per_pivot, block=block).select("vid", "n_links", "component", "kept")
    assert sorted(map(tuple, found.collect())) == brute_vectors(rows)


@pytest.mark.parametrize("spread", [0.001, 0.02, 0.06])
def test_dense_clump(spark, spread):
    """Thousands of near-equal vectors: right links, and what is compared grows with the fringe, not with the square of the clump."""
    draw = np.random.default_rng(6)
    middle, second = draw.normal(size=(2, 8))
    rows = [(k, (middle / np.linalg.norm(middle) + draw.normal(size=8) * spread / 3).tolist(), 0) for k in range(700)]
    rows += [(700 + k, (second / np.linalg.norm(second) + draw.normal(size=8) * spread).tolist(), 0) for k in range(200)]
    rows += [(900 + k, draw.normal(size=8).tolist(), 0) for k in range(60)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    found = vector_join.near_vectors(df, per_pivot=120, block=32).select("vid", "n_links", "component", "kept")
    assert sorted(map(tuple, found.collect())) == brute_vectors(rows)
    if spread < 0.01:
        _, classes = vector_join.vector_classes(df)
        cells = common.written(vector_join.into_cells(classes, vector_join.draw_pivots(classes, per_pivot=120), 0.2), "t")
        members, cores = vector_join.grouped(cells, 0.2, 32)
        n = {r["group"]: r["count"] for r in members.groupBy("group").count().collect()}
        assert n[vector_join.OTHER] < 0.2 * (n[vector_join.CORE] + n[vector_join.SURE]) and cores.count() > 1


def test_every_link_meets_in_a_home_cell(spark):
    draw = np.random.default_rng(4)
    rows = [(k, draw.normal(size=6).tolist(), 0) for k in range(400)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    _, classes = vector_join.vector_classes(df)
    pivots = vector_join.draw_pivots(classes, per_pivot=40)
    assert len(pivots[0, 6]) >= 2
    radius = 0.4
    cells = vector_join.into_cells(classes, pivots, radius).collect()
    home, inside = {r["class"]: r["cell"] for r in cells if r["home"]}, {(r["class"], r["cell"]) for r in cells}
    unit = np.array([r[1] for r in rows])
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    near = np.argwhere(np.linalg.norm(unit[:, None] - unit[None], axis=2) <= radius)
    assert len(home) == 400 and all((b, home[a]) in inside for a, b in near.tolist())
    assert len(inside) < 400 * len(pivots[0, 6])


def test_empty_tables(spark, empty):
    assert line_runs.drop_repeated_lines(empty).count() == 0
    assert minhash.near_duplicates(empty).count() == 0
    assert vector_join.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0
