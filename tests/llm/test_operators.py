"""Each operator against brute force on small inputs, and on nulls, empty and long texts, ties, repeats and clashing columns."""

import hashlib
import math
import random
import re

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from seedrank.llm import decontaminate, fingerprints, kdsearch, langid, licenses, mixing, queries, secrets, sharding, similar, toxicity, urls

DOCS = "doc_id long, text string, lang string, source string, score double, `__extra` string"


def docs(spark, rows):
    """Rows of (doc_id, text, lang, source) with extra columns whose names clash."""
    return spark.createDataFrame([(*r, 0.5, "x") for r in rows], DOCS)


ODD = [(1, None, "en", "a"), (2, "", "de", "b"), (3, "   \n\t", None, None), (4, "word " * 30_000, "en", "a"), (5, "x" * 100_000, "en", "a"), (6, "12345 !!", "fr", None), (7, "plain text here", "en", "b"), (7, "plain text here", "en", "b"), (None, "no id at all", "en", "c")]


@pytest.fixture(scope="module")
def odd(spark):
    return docs(spark, ODD)


@pytest.fixture(scope="module")
def none(spark):
    return docs(spark, [])


# 1


def filled(sizes, share=1.5, repeats=2.0):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    budget, live, target = share * sum(sizes.values()), list(names), {}
    while live:
        level = budget / sum(weight[s] for s in live)
        over = [s for s in live if level * weight[s] > repeats * sizes[s]]
        if not over:
            return target | {s: level * weight[s] for s in live}
        for s in over:
            target[s] = repeats * sizes[s]
            budget -= target[s]
            live.remove(s)
    return target


def test_mix_targets_and_totals(spark):
    rng = random.Random(3)
    rows = [(i, "w " * rng.randint(0, 40), "en", rng.choice(["a", "a", "a", "b", "c", "d", None])) for i in range(3000)]
    out = mixing.mix_sources(docs(spark, rows), chunk_rows=64).toPandas()
    source = {r[0]: r[3] for r in rows}
    size = {r[0]: len(r[1].split()) for r in rows}
    assert all(out["size"] == out["doc_id"].map(size)) and len(out) == len(rows)
    assert (out["taken"] <= 2 * out["size"]).all()
    sizes = {}
    for i, s in source.items():
        sizes[s] = sizes.get(s, 0) + size[i]
    want = filled(sizes)
    for s, t in want.items():
        own = out[[source[i] == s for i in out["doc_id"]]]
        assert own["target"].iloc[0] == pytest.approx(t)
        assert abs(own["taken"].sum() - t) <= 40
        assert abs(own["copies"].sum() - t / sizes[s] * len(own)) < 60
    again = mixing.mix_sources(docs(spark, rows).repartition(7), chunk_rows=64).toPandas()
    assert sorted(zip(out["doc_id"], out["taken"], strict=True)) == sorted(zip(again["doc_id"], again["taken"], strict=True))


def test_mix_odd(odd, none):
    assert mixing.mix_sources(odd).count() == len(ODD)
    assert mixing.mix_sources(none).count() == 0
    assert mixing.mixed_rows(odd.filter("doc_id is not null and doc_id <> 7")).columns == odd.columns


def test_flight_keeps_totals():
    rng = np.random.default_rng(0)
    size = rng.integers(1, 100, 500)
    p = mixing.fly(np.full(500, 0.3), size, 1)
    assert ((p > 0) & (p < 1)).sum() <= 2
    assert p.sum() == pytest.approx(150) and (p * size).sum() == pytest.approx(0.3 * size.sum())
    landed = mixing.land(p, size)
    assert set(landed) <= {0.0, 1.0}


# 2


def test_language_switches_inside_a_text():
    en, de = "the thing that was there with these others", "nicht auch über die schöne Straße zwischen"
    model = langid.fit_chain([(f"{en} " * 4, "en"), (f"{de} " * 4, "de")] * 5)
    (_, words, post), = langid.tag_texts(model, [f"{en} {de}"])
    got = [model.langs[k] for k in post.argmax(axis=1)]
    assert got == ["en"] * 8 + ["de"] * 7 and len(words) == 15
    assert post.sum(axis=1) == pytest.approx(np.ones(15), abs=1e-5)


def test_forward_backward_is_exact():
    rng = np.random.default_rng(1)
    lens, trans, start = np.array([4, 2, 1]), rng.normal(size=(2, 2)), rng.normal(size=2)
    emit = rng.normal(size=(7, 2))
    post, _, _ = langid.forward_backward(emit, lens, trans, start)
    import itertools

    a = 0
    for n in lens:
        total = np.zeros((n, 2))
        for path in itertools.product(range(2), repeat=int(n)):
            w = math.exp(start[path[0]] + sum(emit[a + i, k] for i, k in enumerate(path)) + sum(trans[x, y] for x, y in zip(path, path[1:], strict=False)))
            for i, k in enumerate(path):
                total[i, k] += w
        assert post[a : a + n] == pytest.approx(total / total.sum(axis=1, keepdims=True))
        a += n


def test_language_accuracy_and_odd(spark, odd, none, sf):
    out = queries.op2_identify_languages(spark, sf)
    truth = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang")
    held = out.join(truth, "doc_id").filter("held_out")
    assert held.filter("lang_pred = lang").count() >= 0.95 * held.count()
    got = {r["doc_id"]: r for r in langid.identify_languages(odd).collect()}
    assert langid.identify_languages(odd).columns == [*[c for c in odd.columns if c != "score"], "lang_pred", "score", "n_switches"]
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (1, 2, 3, 6)) and got[4]["lang_pred"] == "en"
    assert langid.identify_languages(none).count() == 0
    assert langid.identify_languages(odd.withColumn("lang", F.lit(None).cast("string"))).filter("lang_pred <> 'und'").count() == 0
    spans = langid.language_spans(odd, langid.fit_chain([("the thing", "en"), ("die Sache", "de")]))
    assert spans.filter("doc_id = 4").agg(F.sum("n_words")).first()[0] == 30_000


# 3


def test_topk_exact_with_ties_and_bad_vectors(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.integers(-3, 4, 6) / 10]) for i in range(400)]
    rows += [(400 + i, [0.5] * 6) for i in range(130)]  # a common vector
    bad = [(900, None), (920, [0.1, None, 0.2, 0.1, 0.1, 0.1]), (940, [float("nan")] * 6), (960, [float("inf")] * 6), (None, [0.1] * 6)]
    df = spark.createDataFrame([(*r, "x") for r in rows + bad], "vec_id long, embedding array<float>, score string")
    out = kdsearch.top_inner_products(df, F.col("vec_id") % 20 == 0, shard_rows=90, leaf=16, page_shards=2, group_queries=7).collect()
    ids = np.array([r[0] for r in rows])
    m = np.floor(64 * np.array([r[1] for r in rows], dtype=np.float32).astype(float)).astype(int)
    want = set()
    for q in ids[ids % 20 == 0]:
        s = m @ m[q]
        order = [j for j in np.lexsort((ids, -s)) if ids[j] != q][:20]
        want |= {(int(q), k + 1, int(ids[j]), int(s[j])) for k, j in enumerate(order)}
    assert {tuple(r) for r in out} == want and len(out) == len(want)


def test_topk_large_components_and_empty(spark):
    df = spark.createDataFrame([(0, [1e12, 1.0]), (1, [2e12, 1.0]), (2, [-1e3, 2.0]), (3, [1.0])], "vec_id long, embedding array<double>")
    got = [tuple(r) for r in kdsearch.top_inner_products(df, F.col("vec_id") == 0).collect()]
    assert got == [(0, 1, 1, (1 << 63) - 1), (0, 2, 2, 64 * 64 * (-(10**15) + 2))]  # scores beyond 64 bits are the largest there is
    small = df.filter("vec_id >= 2")
    assert kdsearch.top_inner_products(small, F.col("vec_id") == 2).count() == 0
    assert kdsearch.top_inner_products(df.limit(0), F.col("vec_id") == 0).count() == 0


def test_topk_counts_repeated_rows(spark):
    """Each row of a repeated candidate, and of a repeated query, takes a place, as in the SQL."""
    rng = np.random.default_rng(4)
    rows = [(i, [float(x) for x in rng.integers(-3, 4, 4)]) for i in range(60)] + [(7, [4.0] * 4)] * 25 + [(70, [3.0, 4.0, 4.0, 4.0])] * 8 + [(0, [1.0, 2.0, 3.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = sorted(tuple(r) for r in kdsearch.top_inner_products(df, F.col("vec_id") % 20 == 0, shard_rows=30, leaf=4).collect())
    want = []
    for q in (0, 20, 40):
        scored = sorted((-int(np.dot(a, b) * 4096), i) for j, b in rows if j == q for i, a in rows if i != q)
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(scored[:20])]
    assert got == want


def test_topk_of_a_shard_beyond_exact_floats():
    """More rows than 2**16 in a shard, and components whose keys fall under -2**62."""
    rng = np.random.default_rng(5)
    # Small positive scores and many rows: the wrong unit makes the pruning bound too large.
    v = np.concatenate([rng.integers(0, 40, (70_000, 2)), rng.integers(1 << 29, 1 << 30, (50, 2)) * -(1 << 1)])
    for vectors, q in ((v[:70_000], np.array([[3, 5], [7, 1]])), (v[70_000:], np.array([[1 << 30, 1 << 30]]))):
        ids = np.arange(len(vectors))
        found = kdsearch.search_shard(ids, vectors, np.arange(len(q)) - 9, q, np.full(len(q), -(1 << 63)), 20, 64)
        row, got, score = found.row, found.id, found.score
        for r in range(len(q)):
            s = vectors @ q[r]
            order = np.lexsort((ids, -s))[:20]
            assert sorted(zip(score[row == r].tolist(), got[row == r].tolist(), strict=True)) == sorted(zip(s[order].tolist(), ids[order].tolist(), strict=True))


def test_topk_walks_and_ships_little_on_clustered_vectors(spark):
    """Vectors in far clusters: a query opens few nodes of a shard, and goes to few of the shards."""
    rng = np.random.default_rng(8)
    centres = rng.normal(size=(16, 8)) * 4
    v = np.floor(64 * (centres[np.arange(4000) % 16] + rng.normal(size=(4000, 8)) * 0.1)).astype(int)
    ids = np.arange(4000)
    found = kdsearch.search_shard(ids, v, ids[:50], v[:50], np.full(50, -(1 << 63)), 10, 16)
    nodes = len(kdsearch.ShardTree(v, 16).begin)
    assert found.visited < 0.2 * 50 * nodes
    df = spark.createDataFrame([(int(i), [float(x) / 64 for x in r]) for i, r in zip(ids, v, strict=True)], "vec_id long, embedding array<double>")
    made = kdsearch.search(df, F.col("vec_id") % 20 == 0, key="vec_id", vector="embedding", k=10, scale=64, shard_rows=100, leaf=16, sample_rows=2000, page_shards=8, group_queries=1000)
    shards, sent = made.index.count(), made.sent.agg(F.sum("n")).first()[0]
    assert shards >= 30 and sent < 0.25 * 200 * (shards - 1)
    got = {tuple(r) for r in kdsearch.top_inner_products(df, F.col("vec_id") % 20 == 0, k=10, shard_rows=100, leaf=16, sample_rows=2000).collect()}
    want = set()
    for q in range(0, 4000, 20):
        s = v @ v[q]
        order = [j for j in np.lexsort((ids, -s)) if j != q][:10]
        want |= {(q, r + 1, int(j), int(s[j])) for r, j in enumerate(order)}
    assert got == want


# 4


def test_simhash_by_definition():
    for text in ("a b c", "One two THREE four five É à", "", "  ", "w " * 70_000 + "end"):
        words = text.encode().lower().split()
        k = min(4, len(words)) or 1
        hs = [xxhash.xxh64_intdigest(b" ".join(words[i : i + k]), 42) for i in range(len(words) - k + 1)] if words else []
        want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)) if len(hs) < 100 else None
        got = fingerprints.simhash(text.encode()) % (1 << 64)
        assert want is None or got == want


def test_spark_hash_is_the_same(spark):
    r = spark.range(1).select(F.xxhash64(F.lit("alpha beta gamma delta")).alias("h")).first()["h"]
    assert r % (1 << 64) == xxhash.xxh64_intdigest(b"alpha beta gamma delta", 42)


@pytest.mark.parametrize("prefix_bits", [4, 12])
def test_ball_links_lose_nothing(spark, prefix_bits):
    rng = random.Random(5)
    prints = {rng.getrandbits(64) for _ in range(60)}
    for p in list(prints):
        for d in (1, 2, 3, 4, 5, 6):
            prints.add(p ^ sum(1 << b for b in rng.sample(range(64), d)))
    base = rng.getrandbits(64)
    prints |= {base ^ (1 << a) ^ (1 << b) for a in range(12) for b in range(a)}  # a thick group
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    df = spark.createDataFrame([(x,) for x in signed], "fp long")
    roots = {r["node"]: r["root"] for r in fingerprints.components(fingerprints.ball_edges(df, prefix_bits=prefix_bits)).collect()}
    parent = {x: x for x in signed}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(signed):
        for b in signed[:i]:
            if ((a ^ b) % (1 << 64)).bit_count() <= 4:
                ra, rb = find(a), find(b)
                parent[max(ra, rb)] = min(ra, rb)
    assert all(roots.get(x, x) == find(x) for x in signed)


def test_groups_odd(spark, odd, none):
    got = {(r["doc_id"], r["component"]) for r in fingerprints.near_duplicate_groups(odd).collect()}
    assert {(1, 1), (2, 1), (3, 1), (7, 7)} <= got
    assert fingerprints.near_duplicate_groups(odd).count() == len(ODD) and fingerprints.near_duplicate_groups(none).count() == 0


# 5


def brute_links(sets, similarity=0.8):
    every = [(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets)) if len(np.intersect1d(sets[i], sets[j])) >= similarity * len(np.union1d(sets[i], sets[j])) - 1e-9]
    return every, fingerprints.union_pairs(np.array([i for i, _ in every], dtype=int), np.array([j for _, j in every], dtype=int), len(sets)).tolist()


def test_alike_links_against_brute_force():
    """Sets around the limit, thick groups and loners: the forest spans just what all pairs span, with no more than a row a set."""
    rng = np.random.default_rng(6)
    for _ in range(15):
        base, sets = rng.integers(0, 1 << 60, 120, dtype=np.uint64), []
        for _ in range(150):
            keep = base[rng.random(120) > rng.choice([0.02, 0.1, 0.15, 0.4])]
            sets.append(np.unique(np.append(keep, rng.integers(0, 1 << 60, rng.integers(0, 30), dtype=np.uint64))) if rng.random() < 0.9 else rng.integers(0, 1 << 60, rng.integers(1, 4), dtype=np.uint64))
        sets = [np.unique(s) if len(s) else base[:1] for s in sets]
        found = similar.alike_links(sets, 0.8)
        every, roots = brute_links(sets)
        assert set(map(tuple, map(sorted, found))) <= set(every) and len(found) < len(sets)
        assert fingerprints.union_pairs(np.array([a for a, _ in found], dtype=int), np.array([b for _, b in found], dtype=int), len(sets)).tolist() == roots


def test_large_groups_are_cut_into_tiles(spark):
    """2,000 different near copies in one unit, cut into many blocks: the same groups as by brute force, and the rows written stay near the rows there are."""
    rng = np.random.default_rng(7)
    base, rows = [f"w{w}" for w in rng.integers(0, 1 << 40, 150)], []
    for i in range(2000):
        copy = list(base)
        for at in rng.integers(0, 150, rng.integers(1, 16)):
            copy[at] = f"v{rng.integers(0, 1 << 40)}"
        rows.append((i, " ".join(copy)))
    sets = [similar.shingle_set(similar.word_hashes(t.encode()), 5) for _, t in rows]
    found = similar.alike_links(sets, 0.8)
    roots = fingerprints.union_pairs(np.array([a for a, _ in found]), np.array([b for _, b in found]), 2000).tolist()
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for block_grams in (1_000_000, 40_000):
        assert {r["doc_id"]: r["component"] for r in similar.similar_groups(df, block_grams=block_grams).collect()} == dict(enumerate(roots))
    members = spark.createDataFrame([(i, 0, len(s)) for i, s in enumerate(sets)], "id long, unit long, n long")
    tiles = similar.meeting_places(members, 0.8, 40_000)
    assert members.count() < tiles.count() < 2 * len(sets) * (sum(map(len, sets)) // 40_000 + 2)
    met = {}
    for r in tiles.collect():
        met.setdefault(tuple(r)[:4], []).append((r["id"], r["block"], r["low"]))
    asked = {(min(a, b), max(a, b)) for (_, _, x, y), at in met.items() for a, k, low in at for b, j, down in at if a != b and not (low and down) and (x == y or k != j)}
    assert all((i, j) in asked for i in range(0, 2000, 7) for j in range(i + 1, 2000) if min(len(sets[i]), len(sets[j])) >= 0.8 * max(len(sets[i]), len(sets[j])))


def test_similar_groups_against_brute_force(spark):
    """Edited copies at 0.8 or more share a group, those below do not, and odd rows are defined."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    rows = []
    for g in range(12):
        base = [word() for _ in range(200)]
        rows.append((10 * g, " ".join(base)))
        rows.append((10 * g + 1, "\t".join(base).upper()))
        for k, edits in ((2, 1), (3, 3), (4, 30)):
            copy = list(base)
            for at in rng.sample(range(200), edits):
                copy[at] = word()
            rows.append((10 * g + k, " ".join(copy)))
    rows += [(900, None), (901, ""), (902, " \n"), (903, "only three words"), (904, "ONLY three  words"), (905, "word " * 50_000), (None, rows[0][1]), (None, "one of its own"), (7, "another of its own")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("id", F.lit("clash")).withColumn("fps", F.lit(1))
    got = {(r["doc_id"], r["component"]) for r in similar.similar_groups(df).collect()}
    sets = []
    for _, t in rows:
        w = (t or "").lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    a, b = [], []
    for i in range(len(rows)):
        for j in range(i + 1, len(rows)):
            if sets[i] == sets[j] or len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a.append(i)
                b.append(j)
    root = fingerprints.union_pairs(np.array(a), np.array(b), len(rows))
    least = {}
    for i, (k, _) in enumerate(rows):
        if k is not None:
            least[root[i]] = min(k, least.get(root[i], k))
    assert got == {(k, least.get(root[i])) for i, (k, _) in enumerate(rows)}
    assert similar.similar_groups(df).count() == len(rows) and similar.similar_groups(df.limit(0)).count() == 0


def test_similar_groups_finds_block_edits_of_long_texts(spark):
    """Pairs at 0.8 to 0.87 that differ in one replaced or appended passage; a scheme with a recall of 0.9 fails here."""
    rng = np.random.default_rng(8)
    rows = []
    for g in range(120):
        n, more = (1000, 5000)[g % 2], rng.uniform(0.8, 0.87)
        made = [f"w{w}" for w in rng.integers(0, 1 << 40, 2 * n)]
        base, other = made[:n], made[n:]
        cut = int(n * (1 - more) / (1 + more)) - 8 if g % 4 < 2 else int(n * (1 / more - 1)) - 8
        at = int(rng.integers(0, n - cut))
        copy = base[:at] + other[:cut] + base[at + cut :] if g % 4 < 2 else base + other[:cut]
        rows += [(2 * g, " ".join(base)), (2 * g + 1, " ".join(copy))]
    got = {r["doc_id"]: r["component"] for r in similar.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [g for g in range(120) if got[2 * g + 1] != 2 * g] == []


def test_similar_groups_asks_every_pair_of_a_large_cluster(spark):
    """Texts of one template at 0.77, in which pairs far apart in id reach 0.8: a failed candidate must not stand for others."""
    rng = np.random.default_rng(9)
    words = lambda n: [f"w{w}" for w in rng.integers(0, 1 << 40, n)]
    shared, rows = words(400), []
    for g in range(150):
        own = words(60)
        rows += [(g, " ".join(shared + own)), (1000 + g, " ".join(shared + own[:30] + words(30)))]
    got = {r["doc_id"]: r["component"] for r in similar.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i + g: g for g in range(150) for i in (0, 1000)}


def rule_of(url):
    m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url or "")
    host, path = ("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in m[1]), m[2]) if m else ("", "")
    fit = [r for r in queries.RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fit, key=lambda r: len(r.text), default=None)
    return host, path, best and best.text, best and best.verdict


def test_urls_rules_and_parts(spark, sf):
    odd_urls = [None, "", "no scheme", "http://", "HTTP://Foo.COM/en/1?x=1#y", "a://b://c/d", "https://example.com/en/7", "https://xexample.com/en/7", "https://www.example.net/de/8?q", "http://É.org/es/#x", "http://a.com:80/en/x", "x" * 50_000, "http://a.net/de/" + "y" * 50_000]
    pages = spark.createDataFrame([(i, u, "h", "clash") for i, u in enumerate(odd_urls + odd_urls[5:7])], "page_id long, url string, host string, rule string")
    for r in urls.filter_urls(pages, queries.RULES).collect():
        host, path, rule, verdict = rule_of((odd_urls + odd_urls[5:7])[r["page_id"]])
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule) and r["verdict"] in ("block", "allow") and verdict in (None, r["verdict"])
    assert urls.filter_urls(pages.limit(0), queries.RULES).count() == 0
    table = {r["page_id"]: r["url"] for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in queries.op5_filter_urls(spark, sf).collect():
        assert (r["host"], r["path"], r["rule"]) == rule_of(table[r["page_id"]])[:3]


def test_boosted_trees_learn_held_out_urls(spark):
    rng = random.Random(1)

    def url(bad):
        name = "".join(rng.choice("abcdefgh0123456789" if bad else "aeioubcdtr") for _ in range(rng.randint(12, 20) if bad else rng.randint(4, 9)))
        return f"http://{name}.{'top' if bad else 'org'}/{'a?x=1&y=2&z=3' if bad and rng.random() < 0.7 else 'page'}"

    rows = [(i, url(i % 2 == 0), None if i % 5 == 0 else "block" if i % 2 == 0 else "allow") for i in range(1000)]
    out = urls.filter_urls(spark.createDataFrame(rows, "page_id long, url string, y string"), [], labels=F.col("y")).filter("page_id % 5 = 0")
    assert out.filter("(page_id % 2 = 0) = (verdict = 'block')").count() >= 195


# 6


def spans_of(text):
    a = re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    out = [(m.start(), 0, m.end()) for m in a.finditer(text) if len(m[2]) >= 12]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 18]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 16]
    return sorted(out)


def test_secrets_base_by_brute_force(spark):
    rng = random.Random(4)
    bits = ["token", "API_KEY", "apikey", "password", "=", ":", " ", "  ", '"', "'", "AKIA", "AKIAAKIA", "ABCDEFGHIJ1234", "deadbeef", "0123456789abcdef", "é", "𝄞", "\n", "zz9.Q/+_-", "secret:"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 40))) for _ in range(400)] + [None, "", "token=secret:abcdefghijklmnop", "x" * 100_000, "token = abcdefghijkl " * 3000]
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, base string")
    for r in secrets.scan_secrets(df).collect():
        assert [(s["start"], s["kind"], s["end"]) for s in r["base"]] == spans_of(texts[r["doc_id"]] or "")
        assert {tuple(s) for s in r["base"]} <= {tuple(s) for s in r["spans"]}


def peak(s, w=20):
    best = 0.0
    for i in range(len(s) - w + 1):
        part = s[i : i + w]
        best = max(best, -sum(part.count(c) / w * math.log2(part.count(c) / w) for c in set(part)))
    return best


def test_secrets_entropy(spark):
    rng = random.Random(6)
    made = ["".join(rng.choice("ABCDEFGHIJKLMNOPabcdefghijklmnop0123456789+/_=-") for _ in range(rng.randint(20, 60))) for _ in range(40)]
    df = spark.createDataFrame([(s,) for s in made], "s string").select("s", secrets.peak_entropy(F.col("s"), 20).alias("h"))
    assert all(r["h"] == pytest.approx(peak(r["s"])) for r in df.collect())
    found = lambda t: [tuple(s) for s in secrets.scan_secrets(spark.createDataFrame([(1, t)], "doc_id long, text string")).first()["spans"]]
    assert found("see Zk3Qw9Lr7Tn2Vx5Bc8Md1Fg here") == [(4, 3, 27)]
    assert found("uuid 123e4567-e89b-42d3-a456-426614174000 and exampleZk3Qw9Lr7Tn2Vx5Bc8") == []
    assert found("antidisestablishmentarianism") == []


def test_secrets_are_not_taken_for_paths_or_examples(spark):
    """Keys with a slash in them and keys beside a harmless stretch are found; paths and names are not."""
    rng = random.Random(11)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    slashed = lambda n: [k[:at] + "/" + k[at + 1 :] for k in ("".join(rng.choice(alphabet) for _ in range(40)) for _ in range(n)) for at in (rng.randint(24, 38),)]
    keys = ["wJalrXUtnFEMIK7MDENGbPxRf/iCYq8Tz3aX", "Zk3Qw9Lr7Tn2Vx5Bc8Md1Fgexample", "aaaaaaaaZk3Qw9Lr7Tn2Vx5Bc8Md1Fg", *slashed(60)]
    clean = ["src/main/python/tests/helpers2", "/usr/share/doc/package12/README", "my-long-kebab-case-name-v2", "exampleexampleexample123", "Zk3Qw9Lr7Texamplen2Vx5Bc8"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(keys + clean)], "doc_id long, text string")
    got = {r["doc_id"] for r in secrets.scan_secrets(df).collect() if r["spans"]}
    assert got == {i for i, k in enumerate(keys) if peak(k) >= 3.7}


def test_secrets_in_very_long_candidates(spark):
    """A megabyte without a break, of each kind that a pattern could go deep on; and one with a span every few characters."""
    rng = random.Random(12)
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
    million = 1_000_000
    base64 = "".join(rng.choices(alphabet, k=million))
    texts = ["x " + base64, "/usr/lib3" * (million // 9), "ab-" * (million // 3) + "c1", "_" * million + "1", "x1" * (million // 2), "deadbeefdeadbeef " * 20_000, "token=abcdefghijk1 " * 20_000]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(len(texts))
    got = {r["doc_id"]: r for r in secrets.scan_secrets(df).collect()}
    assert [tuple(s) for s in got[0]["spans"] if s["kind"] == 3] == [(2, 3, million + 2)]
    assert all(not got[i]["spans"] for i in (1, 2, 3, 4))
    assert [(s["start"], s["end"]) for s in got[5]["base"]] == [(17 * i, 17 * i + 16) for i in range(20_000)] and got[5]["spans"] == got[5]["base"]
    assert [(s["start"], s["end"]) for s in got[6]["base"]] == [(19 * i, 19 * i + 18) for i in range(20_000)]


def test_secrets_candidates_inside_assignments(spark):
    key = "Zk3Qw9Lr7Tn2Vx5Bc8Md1Fg"
    texts = [f"password: {key}", f"token={key}", f"mytoken={key}", f"{key} token: short {key}", " ".join(f"secret = {key}" for _ in range(600)) + f" {key}"]
    df = spark.createDataFrame(list(enumerate(texts)) * 2, "doc_id long, text string")
    got = [(r["doc_id"], [s["start"] for s in r["spans"] if s["kind"] == 3]) for r in secrets.scan_secrets(df).collect()]
    assert sorted(got) == sorted([(0, []), (1, []), (2, [0]), (3, [0, 37]), (4, [len(texts[4]) - len(key)])] * 2)
    assert secrets.scan_secrets(df.limit(0)).count() == 0


# 7


def mutate(rng, t, n):
    t = list(t)
    for _ in range(n):
        k = rng.randrange(len(t))
        kind = rng.randrange(3)
        t[k : k + 1] = [] if kind == 0 else ["q"] if kind == 1 else [t[k], "q"]
    return "".join(t)


def test_decontamination_finds_edited_passages(spark):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 9)))
    item = lambda n: " ".join(word() for _ in range(n))
    items = [(i, item(25)) for i in range(12)] + [(90, None), (91, ""), (92, "tiny"), (0, "Zweiter Text ÄÖÜ " * 6)]
    rows, want = [], set()
    for i in range(60):
        j = rng.randrange(12)
        body = f"{item(80)} {{}} {item(80)}"
        if i % 3 == 0:
            rows.append((i, body.format(mutate(rng, items[j][1], 3).upper().replace(" ", "\n  ")), "en", "a"))
            want.add((i, j))
        elif i % 3 == 1:
            rows.append((i, body.format(" ".join(sorted(items[j][1].split()))), "en", "a"))
        else:
            rows.append((i, item(200), "en", "a"))
    rows += [(100, None, "en", "a"), (101, "", "en", "a"), (102, f"{item(20_000)} {items[3][1]}", "en", "a"), (103, items[4][1], "en", "a"), (103, items[4][1], "en", "a")]
    want |= {(102, 3), (103, 4)}
    bench = spark.createDataFrame([(*x, "n") for x in items], "item_id long, text string, edits string")
    for block in (8_000_000, 500):
        got = decontaminate.contaminated_passages(docs(spark, rows), bench, block_chars=block).collect()
        assert {(r["doc_id"], r["item_id"]) for r in got} == want and sum(r["doc_id"] == 103 for r in got) == 2
    assert decontaminate.contaminated_passages(docs(spark, rows), bench.limit(0)).count() == 0
    assert decontaminate.contaminated_passages(docs(spark, []), bench).count() == 0
    assert decontaminate.without_contaminated(docs(spark, rows), bench).count() == len(rows) - len(want) - 1


def test_decontamination_of_items_that_share_a_prompt(spark):
    """2,000 items with one long prompt: shared windows stand once, memory stays bounded, and every item is still told."""
    import tracemalloc

    rng = random.Random(18)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 9)))
    prompt = " ".join(word() for _ in range(60))
    items = [(i, f"{prompt} {' '.join(word() for _ in range(12))}") for i in range(2000)]
    index = decontaminate.GramIndex(items, 8, 80, 0.1)
    assert len(index.windows) < 2000 * 9 and max(map(len, index.items)) == 2000
    texts = [f"{word()} {prompt} {word()}", " ".join(word() for _ in range(300)), items[5][1], prompt]
    tracemalloc.start()
    found = list(decontaminate.scan(index, texts))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert {(i, item) for i, item, *_ in found} == {(i, item) for i in (0, 2, 3) for item in range(2000)} and peak < 600 << 20
    assert {i for i, *_ in decontaminate.scan(index, texts, each_item=False)} == {0, 2, 3} and len(list(decontaminate.scan(index, texts, each_item=False))) == 3
    bench = spark.createDataFrame([(None, items[0][1])], "item_id long, text string")
    assert [r["item_id"] for r in decontaminate.contaminated_passages(docs(spark, [(1, items[0][1], "en", "a")]), bench).collect()] == [None]


def test_qgram_bound_never_loses_a_window():
    rng = random.Random(8)
    text = "".join(rng.choice("abcdefgh ") for _ in range(80))
    text = " ".join(text.split()).ljust(80, "z")
    index = decontaminate.GramIndex([(1, text)], 8, 80, 0.1)
    for n in range(9):
        for _ in range(20):
            other = f"{'y ' * 30}{mutate(rng, text, n)}{' x' * 30}"
            assert list(decontaminate.scan(index, [other])), n


# 8


def test_shards_even_stable_and_odd(spark, odd):
    names = [f"shard-{i}" for i in range(16)]
    table = sharding.fill(names, 4099)
    counts = np.bincount(table)
    assert counts.max() - counts.min() <= 1
    fewer = sharding.fill(names[:-1], 4099)
    kept = [a == b for a, b in zip(table, fewer, strict=True) if a != 15]
    assert sum(kept) / len(kept) > 0.8
    out = sharding.place(odd.withColumn("slot", F.lit("x"))).collect()
    assert len(out) == len(ODD)
    for r in out:
        slot = int(hashlib.md5(("" if r["doc_id"] is None else str(r["doc_id"])).encode()).hexdigest()[:15], 16) % 4099
        assert (r["slot"], r["shard"]) == (slot, table[slot])
    with pytest.raises(ValueError, match="prime"):
        sharding.fill(names, 100)


# 9


def toxic_rows(n=600):
    rng = random.Random(9)
    insults, plain = ["dunderhead", "nincompoop", "blatherskite", "scallywag"], ["".join(rng.choice("aeioulmnrst") for _ in range(rng.randint(3, 9))) for _ in range(400)]
    rows = []
    for i in range(n):
        words = [rng.choice(plain) for _ in range(rng.randint(10, 60))]
        if i % 4 == 0:
            for _ in range(3):
                words.insert(rng.randrange(len(words)), rng.choice(insults))
        rows.append((" ".join(words), int(i % 4 == 0)))
    return rows


def test_toxicity_tolerates_gaps_and_inserted_letters():
    rows = toxic_rows()
    model = toxicity.fit_kernel(rows[:400])
    score = toxicity.score_texts(model, [t for t, _ in rows[400:]])
    assert sum((s >= 0.5) == bool(y) for s, (_, y) in zip(score, rows[400:], strict=True)) >= 195
    clean = rows[401][0]
    for hidden in ("nincom-poop d.u.n.d.e.r.h.e.a.d", "n i n c o m p o o p dunderxhead", "blaxtherskite DUNDERHEAD!!"):
        assert toxicity.score_texts(model, [f"{clean} {hidden}"])[0] >= 0.5, hidden


def test_folded_weights_are_the_kernel():
    words = ["dunderhead", "dunderxhead", "plain"]
    weights = np.random.default_rng(0).normal(size=1 << toxicity.BITS)
    model = toxicity.KernelModel(weights, 0.0, np.zeros(5), 4, 6, 0.8)
    from itertools import combinations

    for w, got in zip(words, toxicity.margins(model, words), strict=True):
        marked = f"\x02{w}\x03"
        total = norm = 0.0
        for at in combinations(range(len(marked)), 4):
            if at[-1] - at[0] < 6:
                h = toxicity.gram_hash([np.array([ord(marked[i])], dtype=np.uint32) for i in at], 0, toxicity.BITS)[0]
                k = 0.8 ** (at[-1] - at[0] - 3)
                total, norm = total + k * weights[h], norm + k * k
        assert got == pytest.approx(total / math.sqrt(norm))


def test_nystroem_features_are_the_kernel_of_landmarks():
    """Features of landmarks give back their kernel matrix, the kernel is as by its definition, and the folded weights are features times theta."""
    from itertools import combinations

    marks = ["dunderhead", "nincompoop", "scallywag", "plain", "aeiou", "thunder"]

    def by_definition(a, b):
        def seen(w):
            out = {}
            for at in combinations(range(len(w) + 2), 4):
                if at[-1] - at[0] < 6:
                    k = "".join(f"\x02{w}\x03"[i] for i in at)
                    out[k] = out.get(k, 0) + 0.8 ** (at[-1] - at[0] - 3)
            return out

        one, two = seen(a), seen(b)
        norm = lambda w: math.sqrt(sum(0.64 ** (at[-1] - at[0] - 3) for at in combinations(range(len(w) + 2), 4) if at[-1] - at[0] < 6))
        return sum(v * two.get(k, 0) for k, v in one.items()) / norm(a) / norm(b)

    made = toxicity.Nystroem(marks, 4, 6, 0.8)
    words = [*marks, "dunderxhead", "plane"]
    assert np.allclose(made.kernel(words), [[by_definition(w, m) for m in marks] for w in words], atol=1e-3)
    x = made.features(marks)
    assert np.allclose(x @ x.T, made.kernel(marks), atol=1e-3)
    theta = np.random.default_rng(1).normal(size=len(marks))
    model = toxicity.KernelModel(made.folded(theta), 0.0, np.zeros(5), 4, 6, 0.8)
    assert np.allclose(toxicity.margins(model, words), made.features(words) @ theta, atol=1e-3)


def test_svm_is_the_least_of_its_loss():
    """No small step from the solution lowers the squared hinge loss with its ridge."""
    rng = np.random.default_rng(2)
    x, y = rng.normal(size=(200, 6)), np.where(rng.random(200) < 0.4, 1.0, -1.0)
    weight, ridge = np.full(200, 1 / 200), np.full(6, 1e-3)
    loss = lambda t: (weight * np.maximum(0, 1 - y * (x @ t)) ** 2).sum() + (ridge * t * t).sum()
    theta = toxicity.svm(x, y, weight, ridge, np.zeros(6))
    assert all(loss(theta) <= loss(theta + 1e-3 * step) + 1e-12 for step in rng.normal(size=(100, 6)))


def test_toxicity_odd(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (4, 0), (None, 1), (7, None)], "doc_id long, toxic int")
    out = toxicity.score_toxicity(odd, labels)
    assert out.count() == len(ODD) and out.filter("score = 0").count() == len(ODD)
    rows = [(i, t, "en", "a") for i, (t, _) in enumerate(toxic_rows(300))] + [(1000 + i, r[1], r[2], r[3]) for i, r in enumerate(ODD)]
    labels = spark.createDataFrame([(i, y) for i, (_, y) in enumerate(toxic_rows(300))], "doc_id long, toxic int")
    out = toxicity.score_toxicity(docs(spark, rows), labels)
    assert out.count() == len(rows) and out.filter("score is null or score < 0 or score > 1").count() == 0
    assert out.filter("doc_id >= 1000 and score >= 0.5").count() == 0
    assert toxicity.score_toxicity(none, labels).count() == 0


# 10


def test_licenses_by_brute_force(spark):
    rng = random.Random(10)
    bits = [*"under the MIT license apache version 2 cc by nc cc-by-nc é 中文 gnu".split(), "\n", "under the mit license", "cc by nc,", "apache license. version 2"]
    texts = [" ".join(rng.choice(bits) for _ in range(rng.randint(0, 30))) for _ in range(300)] + [None, "", "cc by nc " * 20_000, "x" * 100_000]
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, labels string")
    for r in licenses.scan_licenses(df).collect():
        t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in texts[r["doc_id"]] or "")
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t)
        at = [(i, label) for p, label in licenses.PHRASES.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
        assert (r["n_words"], r["n_base"]) == (len(words), len(at))
        assert (r["first_word"], r["last_word"]) == ((min(at)[0], max(at)[0]) if at else (None, None))
        assert r["base_labels"] == ",".join(sorted({x for _, x in at})) and set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(","))
        assert 0 <= r["score"] <= 1


def test_licenses_templates(spark):
    filler = [(i, f"common words of text number {i}", "en", "a") for i in range(50)]
    rows = [(100, "x y z This work is licensed under the GNU General Public License, version 3. more", "en", "a"), (101, "general public license of the gnu version 3 licensed", "en", "a"), (102, "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", "en", "a")]
    got = {r["doc_id"]: r["labels"] for r in licenses.scan_licenses(docs(spark, filler + rows)).collect()}
    assert got[100] == "gpl-3" and got[101] == "" and got[102] == "bsd" and all(got[i] == "" for i in range(50))


def test_licenses_of_a_text_with_many_notices(spark):
    """Every template is found, though the text holds far more licence words than any one of them."""
    filler = [(i, f"common words of text number {i}", "en", "a") for i in range(50)]
    rows = [(100, " x y ".join(t[1] for t in licenses.TEMPLATES), "en", "a")]
    got = {r["doc_id"]: r["labels"] for r in licenses.scan_licenses(docs(spark, filler + rows)).collect()}
    assert got[100] == ",".join(sorted({t[0] for t in licenses.TEMPLATES}))


def test_licenses_of_a_table_under_one_notice(spark):
    """A notice is found however many of the texts hold it, and in a table of one text."""
    notice = licenses.TEMPLATES[0][1]
    for n in (1, 40):
        got = licenses.scan_licenses(docs(spark, [(i, f"file {i}: {notice}", "en", "a") for i in range(n)])).collect()
        assert [r["labels"] for r in got] == ["mit"] * n and all(r["score"] == pytest.approx(1) for r in got)


def test_licenses_positions_by_brute_force():
    """Every start of every template, weighed in full, over damaged and overlapping notices: the index finds the same labels and scores."""
    rng = random.Random(14)
    filler = ["software", "license", "the", "copy", "x", "granted", "under", "of"]
    texts = []
    for _ in range(150):
        words = []
        for t in rng.sample(licenses.TEMPLATES, rng.randint(0, 4)):
            notice = t[1].split()
            words += [w if rng.random() > 0.15 else rng.choice(filler) for w in notice[rng.randint(0, 3) :]] + rng.choices(filler, k=rng.randint(0, 5))
        texts.append([w.encode() for w in words])
    vocabulary = {w for t in licenses.TEMPLATES for w in t[1].encode().split()}
    df = {w: rng.randint(0, 150) for w in vocabulary}
    index = licenses.PositionalIndex(licenses.TEMPLATES, 150, df, 0.7)
    found = 0
    for words in texts:
        want = {}
        for label, notice, keys in licenses.TEMPLATES:
            ws = notice.encode().split()
            weight = [math.log(1 + 150 / max(1, df[w])) for w in ws]
            for start in range(-len(ws), len(words) + 1):
                there = sum(x for p, x in enumerate(weight) if 0 <= start + p < len(words) and words[start + p] == ws[p]) / sum(weight)
                stretch = b" " + b" ".join(words[max(0, start - 2) : max(0, start + len(ws) + 2)]) + b" "
                if there >= 0.7 and any(b" " + k.encode() + b" " in stretch for k in keys):
                    want[label] = max(want.get(label, 0.0), there)
        got = index.match(words)
        assert got.keys() == want.keys() and all(got[k] == pytest.approx(min(1.0, want[k])) for k in want)
        found += len(want)
    assert found > 100


def test_licenses_odd(spark, odd, none):
    assert licenses.scan_licenses(none).count() == 0
    got = {(r["doc_id"], r["n_words"], r["n_base"], r["labels"], r["score"]) for r in licenses.scan_licenses(odd).collect()}
    assert {(1, 0, 0, "", 0.0), (2, 0, 0, "", 0.0), (4, 30_000, 0, "", 0.0), (7, 3, 0, "", 0.0)} <= got and licenses.scan_licenses(odd).count() == len(ODD)
    common = spark.createDataFrame([(i, licenses.TEMPLATES[0][1]) for i in range(50)] + [(99, "nothing of the kind")], "doc_id long, text string")
    assert {r["labels"] for r in licenses.scan_licenses(common).filter("doc_id < 50").collect()} == {"mit"} and licenses.scan_licenses(common).filter("doc_id = 99 and labels = ''").count() == 1


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_queries_with_sql(spark, sf, name):
    import duckdb

    c = duckdb.connect()
    for t in ("documents", "pages", "embeddings"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = c.execute(queries.oracle_sql()[name])
    names = [d[0] for d in want.description]
    df = queries.queries()[name](spark, sf)
    assert sorted(df.columns) == sorted(names)
    assert sorted(tuple(map(str, r)) for r in want.fetchall()) == sorted(tuple(str(r[c]) for c in names) for r in df.collect())
