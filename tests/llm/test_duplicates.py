import random
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from recurra.llm import embedding_dups, near_copies, simhash, substring_dedup
from recurra.operators.components import components
from tests.llm.conftest import prose


def roots(n, pairs):
    up = list(range(n))

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return [find(x) for x in range(n)]


def test_fingerprint_against_bits():
    import xxhash

    for text in (None, "", " \n", "One", "one TWO", "a b c", prose(3), "É B c d"):
        words = (text or "").encode().lower().split()
        grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
        h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0
        assert simhash.fingerprint(text) % (1 << 64) == want


@pytest.mark.parametrize("cap", [2, 64])
def test_links_reach_all_pairs_within_two_bits(spark, cap):
    rng = random.Random(cap)
    seeds = [rng.getrandbits(64) for _ in range(30)]
    values = {s for s in seeds} | {s ^ (1 << rng.randrange(64)) ^ (rng.random() < 0.6 and 1 << rng.randrange(64)) for s in seeds for _ in range(12)}
    values |= {seeds[0] ^ (1 << i) for i in range(40)} | {0, (1 << 63), (1 << 63) | 3}
    fps = sorted(v - (1 << 64) if v >> 63 else v for v in values)
    got = [(r.a, r.b) for r in simhash.links(spark.createDataFrame([(v,) for v in fps], "fp long"), cap=cap).collect()]
    assert all(bin((a ^ b) % (1 << 64)).count("1") <= 2 for a, b in got)
    at = {v: i for i, v in enumerate(fps)}
    near = [(i, j) for i, a in enumerate(fps) for j, b in enumerate(fps[:i]) if bin((a ^ b) % (1 << 64)).count("1") <= 2]
    assert roots(len(fps), [(at[a], at[b]) for a, b in got]) == roots(len(fps), near)


def test_near_duplicates_and_one_of_each(spark, odd, odd_wide, odd_rows, nothing):
    fp = {(d, t): simhash.fingerprint(t) for d, t, *_ in odd_rows}
    values = sorted(set(fp.values()))
    near = [(i, j) for i, a in enumerate(values) for j, b in enumerate(values[:i]) if bin((a ^ b) % (1 << 64)).count("1") <= 2]
    root = dict(zip(values, roots(len(values), near)))
    low = {}
    for (d, _), f in fp.items():
        if d is not None:
            low[root[f]] = min(low.get(root[f], d), d)
    want = Counter((d, fp[(d, t)], low.get(root[fp[(d, t)]])) for d, t, *_ in odd_rows)
    for df in (odd, odd_wide):
        assert Counter((r.doc_id, r.fp, r.component_id) for r in simhash.near_duplicates(df).collect()) == want
    out = simhash.one_of_each(odd_wide)
    rows = out.collect()
    assert out.columns == odd_wide.columns and len(rows) == len(set(root.values()))
    assert {root[fp[(r.doc_id, r.text)]] for r in rows} == set(root.values())
    assert simhash.near_duplicates(nothing).collect() == [] and simhash.one_of_each(nothing).collect() == []


@pytest.mark.parametrize("bits", [1, 2, 3, 4])
def test_members_of_large_entries_meet_around_values(spark, bits):
    rng = random.Random(40 + bits)
    seeds = [rng.getrandbits(63) for _ in range(4)]
    fps = sorted({s ^ sum(1 << b for b in rng.sample(range(63), rng.randrange(2 * bits + 1))) for s in seeds for _ in range(8)})
    got = [(r.a, r.b) for r in simhash.around(spark.createDataFrame([(v,) for v in fps], "fp long"), bits).distinct().collect()]
    assert all(bin((a ^ b) % (1 << 64)).count("1") <= bits for a, b in got)
    near = [(i, j) for i, a in enumerate(fps) for j, b in enumerate(fps[:i]) if bin((a ^ b) % (1 << 64)).count("1") <= bits]
    at = {v: i for i, v in enumerate(fps)}
    assert roots(len(fps), [(at[a], at[b]) for a, b in got]) == roots(len(fps), near)


@pytest.mark.parametrize("bits", [1, 3, 5])
def test_links_take_any_number_of_bits(spark, bits):
    rng = random.Random(bits)
    seeds = [rng.getrandbits(63) for _ in range(12)]
    fps = sorted({s ^ sum(1 << b for b in rng.sample(range(62), rng.randrange(bits + 2))) for s in seeds for _ in range(12)})
    got = {(r.a, r.b) for r in simhash.links(spark.createDataFrame([(v,) for v in fps], "fp long"), bits, cap=64).collect()}
    assert got == {(a, b) for i, b in enumerate(fps) for a in fps[:i] if bin(a ^ b).count("1") <= bits}


def test_pipeline_drops_copies_from_similarity_four_fifths_on(spark):
    rng, rows = random.Random(5), []
    for k in range(8):
        base = prose(900 + k, 200).split()
        for i in range(12):
            words = list(base)
            for at in rng.sample(range(200), i // 2):
                words[at] = f"new{k}x{i}x{at}"
            rows.append((len(rows), " ".join(words)))
    grams = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.lower().split() for _, t in rows)]
    near = [(i, j) for i in range(len(rows)) for j in range(i) if len(grams[i] & grams[j]) >= 0.8 * len(grams[i] | grams[j])]
    root = roots(len(rows), near)
    assert len(near) > len(simhash.links(simhash.fingerprints(spark.createDataFrame(rows, "doc_id long, text string"))).collect())
    got = near_copies.near_copies(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r.doc_id: r.component_id for r in got} == dict(enumerate(root))
    import corpus_pipeline

    kept = dict(corpus_pipeline.STAGES)["simhash"](spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    assert {r.doc_id for r in kept} == set(root)


def test_pipeline_links_by_simhash(spark, monkeypatch):
    """Without a band in common, texts within two bits and of similarity 0.8 meet by their fingerprints alone; equal ones that are not similar stay."""
    import corpus_pipeline

    base = prose(77, 2000)
    line = "always the same line here "
    texts = [base, base + " more", prose(78), line * 400 + "one two", line * 400 + " ".join(f"w{i}" for i in range(7)), prose(79)]
    sims = [simhash.fingerprint(t, 5) for t in texts]
    assert all(bin((sims[i] ^ sims[j]) % (1 << 64)).count("1") <= 2 for i, j in ((0, 1), (3, 4)))
    monkeypatch.setattr(near_copies, "bands", lambda hashes: [int(hashes.sum() >> 1)])
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r.doc_id for r in corpus_pipeline.simhash_stage(spark, docs, "").collect()} == {0, 2, 3, 4, 5}


def brute_vectors(rows, threshold=0.98):
    fit = [(i, np.array(v, float), lab) for i, (_, v, lab) in enumerate(rows) if lab is not None and v and all(x is not None and np.isfinite(x) for x in v) and np.linalg.norm(np.array(v, float))]
    n, pairs = [0] * len(rows), []
    for a in range(len(fit)):
        for b in range(a):
            (i, x, p), (j, y, q) = fit[a], fit[b]
            if p == q and len(x) == len(y) and x @ y / np.linalg.norm(x) / np.linalg.norm(y) >= threshold:
                n[i] += 1
                n[j] += 1
                pairs.append((i, j))
    return n, roots(len(rows), pairs)


@pytest.mark.parametrize("tile", [4, 1024])
def test_vectors(spark, tile):
    rng = np.random.default_rng(tile)
    rows, k = [], 0
    for label in (0, 1, None):
        for _ in range(8):
            centre = rng.normal(size=24)
            for _ in range(6):
                rows.append((k, [float(np.float32(x)) for x in centre + rng.normal(size=24) * 0.08], label))
                k += 1
    rows += [(k, rows[0][1], 0), (k + 1, rows[0][1], 0), (k + 2, None, 0), (k + 3, [], 0), (k + 4, [0.0] * 24, 0), (k + 5, [None] * 24, 1), (k + 6, [float("nan")] * 24, 1), (k + 7, [1.0, 2.0], 0), (k + 8, [2.0, 4.0], 0), (k + 9, [float("inf")] * 24, 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    n, root = brute_vectors(rows)
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in embedding_dups.near_duplicates(df, tile=tile).collect()}
    assert got == {r[0]: (n[i], rows[root[i]][0], root[i] == i) for i, r in enumerate(rows)} and max(n) >= 5
    assert embedding_dups.near_duplicates(df.where("false")).collect() == []


def test_pruned_products_lose_nothing():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(200, 40))
    x[100:] = x[:100] + rng.normal(size=(100, 40)) * 0.2
    x /= np.linalg.norm(x, axis=1)[:, None]
    i, j = embedding_dups.linked(x, x, 0.9, lead=8)
    assert set(zip(i.tolist(), j.tolist())) == set(zip(*(k.tolist() for k in np.nonzero(x @ x.T >= 0.9))))


def test_embeddings_table_against_sql(spark, sf):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW embeddings AS SELECT * FROM '{sf}/embeddings.parquet'")
    want = {tuple(r) for r in con.sql(f"SELECT vec_id, n_links, component_id, kept FROM ({embedding_dups.ORACLE_SQL})").fetchall()}
    assert {(r.vec_id, r.n_links, r.component_id, r.kept) for r in embedding_dups.query(spark, sf).collect()} == want


def brute_repeats(rows, passage=25):
    """Reference result by dictionaries, over the same units."""
    import xxhash

    every = []
    for d, t in dict.fromkeys(rows):
        every += [((d is None, d if d is not None else 0, xxhash.xxh3_64_intdigest(t or "") >> 1, u[0]), d, u) for u in substring_dedup.units(t)]
    first = {}
    for rank, d, u in every:
        first[u[4:]] = min(first.get(u[4:], rank), rank)
    again = {}
    for rank, d, u in every:
        if rank != first[u[4:]]:
            again.setdefault(rank[:3], {}).setdefault(u[0], []).append(u)
    out = Counter()
    for key, by in again.items():
        run, last = [], None
        for k in sorted(by):
            if last is not None and k != last + 1:
                out.update([(key, run[0][1], run[-1][2])] if sum(u[3] for u in run) >= passage else [])
                run = []
            run += by[k]
            last = k
        out.update([(key, min(u[1] for u in run), max(u[2] for u in run))] if sum(u[3] for u in run) >= passage else [])
    return out


def test_substring_repeats(spark, nothing):
    shared = prose(77, 80)
    rows = [(k, prose(200 + k) + "\n" + (shared if k % 3 == 0 else "") + "\n" + prose(300 + k)) for k in range(12)]
    rows += [(50, shared.upper()), (51, None), (52, ""), (None, shared), (53, "All rights reserved.\nA short common line here too.")] + [(54 + k, prose(400 + k) + "\nA short common line here too.") for k in range(3)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = substring_dedup.repeats(df).collect()
    want = brute_repeats(rows)
    assert Counter((r.doc_id is None, r.doc_id or 0, r.start, r.end) for r in got) == Counter((k[0], k[1], a, b) for (k, a, b) in want)
    hit = {r.doc_id for r in got}
    assert hit == {3, 6, 9, 50, None} and {r.kept_doc_id for r in got} == {0}
    for r in got:
        text = dict(rows)[r.doc_id]
        assert " ".join(text[r.start : r.end].lower().split())[:20] in " ".join(shared.lower().split())
    assert substring_dedup.repeats(nothing).collect() == []
    assert substring_dedup.strip("abcdef", [(1, 3), (2, 4)]) == "aef"


def test_units_keep_offsets():
    text = "One two three four five. Six seven eight nine ten!\n\n  Eleven twelve thirteen fourteen fifteen\n---\nshort\n 漢字。かな! "
    found = [text[a:b] for _, a, b, *_ in substring_dedup.units(text)]
    assert found == ["One two three four five.", "Six seven eight nine ten!", "Eleven twelve thirteen fourteen fifteen", "short", "漢字。", "かな!"]


def test_short_lines_unspaced_scripts_equal_rows_and_any_id(spark):
    verse, han = "\n".join(prose(900 + k, 4).replace(".", "").replace("\n", "") for k in range(20)), "。".join("".join(chr(0x4E00 + (37 * k * j + j) % 5000) for j in range(12)) for k in range(1, 9)) + "。"
    rows = [("a", verse), ("b", "intro here\n" + verse + "\noutro there"), ("b", "intro here\n" + verse + "\noutro there"), ("c", han), ("d", "前文だけ。" + han), ("e", "All rights reserved."), ("f", "All rights reserved.")]
    df = spark.createDataFrame(rows, "doc_id string, text string").withColumns({n: F.lit(1) for n in ("doc", "row", "unit", "start", "end", "words", "high", "low", "kept", "run", "source")})
    got = {(r.doc_id, r.start, r.end, r.kept_doc_id) for r in substring_dedup.repeats(df).collect()}
    assert got == {("b", 11, 11 + len(verse), "a"), ("d", 5, 5 + len(han), "c")}
    whole = substring_dedup.repeats(df, passage=0).collect()
    assert {r.doc_id for r in whole} == {"b", "d", "f"} and Counter((r.doc_id is None, r.doc_id, r.start, r.end) for r in whole) == Counter((k[0], k[1], a, b) for (k, a, b) in brute_repeats(rows, 0))


@pytest.mark.parametrize("kind", ["float", "double"])
def test_vectors_on_either_side_of_the_threshold(spark, kind):
    rng, rows = np.random.default_rng(4), []
    for k in range(40):
        x, y = rng.normal(size=(2, 16))
        x /= np.linalg.norm(x)
        y -= (x @ y) * x
        y /= np.linalg.norm(y)
        t = 0.98 + (1 if k % 2 else -1) * 10.0 ** -(6 + k % 4)
        rows += [(2 * k, (3 * x).tolist(), k), (2 * k + 1, (t * x + np.sqrt(1 - t * t) * y).tolist(), k)]
    if kind == "float":
        rows = [(i, [float(np.float32(c)) for c in v], lab) for i, v, lab in rows]
    n, root = brute_vectors(rows)
    df = spark.createDataFrame(rows, f"vec_id long, embedding array<{kind}>, label int").withColumns({c: F.lit("clash") for c in ("vector", "fit", "h1", "dim", "tile", "cid")})
    got = {r.vec_id: (r.n_links, r.component_id) for r in embedding_dups.near_duplicates(df).collect()}
    assert got == {i: (n[i], rows[root[i]][0]) for i in range(len(rows))} and (kind == "float" or sum(n) == 40)
    twice = Counter((r.vec_id, r.n_links) for r in embedding_dups.near_duplicates(df.union(df)).collect())
    assert twice == Counter({(i, 2 * n[i] + 1): 2 for i in range(len(rows))})


def test_far_tiles_are_skipped(spark):
    rng = np.random.default_rng(6)
    centres = rng.normal(size=(12, 24))
    rows = [(k, (centres[k % 12] + rng.normal(size=24) * 0.02).tolist(), 1) for k in range(600)]
    classes = spark.createDataFrame([(i, 1, "1", 24, v) for i, v, _ in rows], "cid long, n long, label string, dim int, vector array<double>")
    stored = embedding_dups.tiles(classes, embedding_dups.axes(classes), 0.2, 16).cache()
    assert stored.count() == 600 and stored.groupBy("tile").count().agg(F.max("count")).first()[0] <= 16
    boxes = stored.where("cells is not null")
    met, n = embedding_dups.meetings(boxes, 0.98).count(), boxes.count()
    assert n <= met < n * (n + 1) / 4
    want, _ = brute_vectors(rows)
    assert {r.vec_id: r.n_links for r in embedding_dups.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int"), tile=16).collect()} == dict(enumerate(want))


def test_components_with_hubs_and_chains(spark):
    pairs = [(0, k) for k in range(1, 400)] + [(1000 + k, 1001 + k) for k in range(300)] + [(5000, 5001), (5001, 5000), (7, 7), (None, 3), (399, 2000)]
    got = {r.node: r.component for r in components(spark.createDataFrame(pairs, "a long, b long"), "a", "b").collect()}
    assert got == {k: 0 for k in [*range(400), 2000]} | {k: 1000 for k in range(1000, 1301)} | {5000: 5000, 5001: 5000}


def test_block_chains_settle():
    i = np.arange(4999)
    names = np.random.default_rng(1).permutation(5000) + 7
    assert set(embedding_dups.settle(5000, i, i + 1, names).tolist()) == {7}


@pytest.mark.parametrize("tile", [4, 256])
def test_tiles_join_what_is_similar(spark, tile):
    rng = random.Random(tile)
    texts, groups = {}, []
    for g in range(6):
        base = prose(700 + g, 150).lower().split()
        for i in range(11):
            words = list(base)
            for at in rng.sample(range(150), 1 + 2 * (i % 7)):
                words[at] = f"w{g}x{i}x{at}"
            t = " ".join(words)
            fp = near_copies.digest(t.encode().split())
            texts[fp] = t
            groups.append((g, fp))
    parts = {fp: fp for _, fp in groups}
    main = {g: max(fp for h, fp in groups if h == g) for g in range(6)}
    df = spark.createDataFrame([(g, fp, parts[fp], main[g]) for g, fp in groups], "value long, fp long, part long, main long")
    sets = near_copies.shingle_sets(spark.createDataFrame([(t,) for t in texts.values()], "text string"), 5, "text")
    got = [(r.a, r.b) for r in near_copies.compared(df, sets, 0.8, tile).collect()]
    grams = {fp: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} for fp, w in ((fp, t.split()) for fp, t in texts.items())}
    fps = sorted(texts)
    near = [(i, j) for i in range(len(fps)) for j in range(i) if len(grams[fps[i]] & grams[fps[j]]) >= 0.8 * len(grams[fps[i]] | grams[fps[j]])]
    at = {fp: i for i, fp in enumerate(fps)}
    assert all((max(at[a], at[b]), min(at[a], at[b])) in near for a, b in got)
    assert roots(len(fps), [(at[a], at[b]) for a, b in got]) == roots(len(fps), near) and len(set(roots(len(fps), near))) > 6


@pytest.mark.parametrize("find", [simhash.near_duplicates, near_copies.near_copies])
def test_growing_tables_are_not_broadcast(spark, monkeypatch, tmp_path, find):
    """Spark sizes stored and exploded tables too low, so no join may be left to its choice."""
    rows = [(k, prose(k % 12) + (" more" if k % 3 else ""), "en", "s", 1) for k in range(40)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/docs")
    docs, plans = spark.read.parquet(f"{tmp_path}/docs"), []  # files have a size, by which Spark would choose
    plan = lambda df: plans.append(df._jdf.queryExecution().executedPlan().toString()) or df
    for module in (simhash, near_copies):
        monkeypatch.setattr(module, "cut", lambda df, cut=module.cut: cut(plan(df)))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "1g")
    try:
        plan(simhash.one_of_each(docs, find=find)).count()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert any("SortMergeJoin" in p for p in plans) and not any("Broadcast" in p for p in plans)
