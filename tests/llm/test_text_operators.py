"""Each text operator against brute force or an exact round trip, and on awkward tables."""

import collections
import hashlib
import itertools
import math
import random
import struct
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from conflate.llm import exact_dedup, mixing, packing, pitman_yor, quality, sharding, simhash, substring_dedup, topk, url_filter
from conflate.llm.text import word_count

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, ids=None, sources=None):
    ids = ids or list(range(len(texts)))
    sources = sources or ["a"] * len(texts)
    return spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in zip(ids, texts, sources, strict=True)], DOCS)


def prose(rnd, n, vocab=400):
    return " ".join(f"w{int(rnd.paretovariate(0.7)) % vocab}x{rnd.randrange(vocab)}" for _ in range(n))


@pytest.fixture(scope="module")
def awkward(spark):
    """Nulls everywhere, empty and blank texts, a long text, repeated rows, a null and a repeated id, clashing extra columns."""
    rnd = random.Random(1)
    long_ = prose(rnd, 30_000)
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, " \t\n", "en", "b", 3), (4, "a b c", "en", "a", 5), (5, "a b c", "en", None, 5), (5, "a b c", "en", None, 5), (None, "x y z q", "en", "c", 7), (6, long_, "en", "a", 9), (7, long_, "en", "b", 9), (8, "é ß 中文 <|endoftext|>", "de", "b", 3)]
    df = spark.createDataFrame([(*r, "s", 1, 2) for r in rows], DOCS + ", score string, shard int, target int")
    return df.withColumn("key", F.lit("k")).withColumn("digest", F.lit(0))


def shape(df):
    return df.count()


def test_every_operator_takes_awkward_and_empty_tables(spark, awkward):
    labels = spark.createDataFrame([(2, 0, 0), (4, 1, 0), (None, 1, 0), (6, None, 0)], "doc_id long, quality int, toxic int")
    for df, n in ((awkward, 10), (awkward.where("false"), 0)):
        assert shape(simhash.simhash_components(df)) == n
        assert shape(exact_dedup.exact_duplicates(df)) == n
        assert shape(quality.score_quality(df, labels)) == n
        assert shape(quality.score_quality(df, labels.where("false"))) == n
        assert shape(sharding.histogram_shards(df)) == n
        mix, rows = mixing.settle(df)
        assert shape(mix.decide(rows)) == n
        assert mixing.mixed_rows(df).select("row.*").columns == df.columns
        assert shape(pitman_yor.score_texts(df, ~pitman_yor.held_out())) == n
        assert packing.pack_documents(df).select("doc_id", "piece").count() >= n
        assert substring_dedup.repeated_passages(df).where("doc_id not in (6, 7)").count() == 0
        assert exact_dedup.drop_exact_duplicates(df).columns == df.columns
        assert shape(exact_dedup.drop_exact_duplicates(df)) == min(n, 6)
        assert simhash.drop_near_duplicates(df).columns == df.columns
        assert mixing.mixed_rows(df).count() >= 0
        assert substring_dedup.cut_repeats(df, substring_dedup.repeated_passages(df)).columns == df.columns
        assert packing.packed_sequences(df).select(F.sum(F.size("doc_ids"))).first()[0] in ((None,) if n == 0 else range(n, 2000))


def test_pages_and_vectors_take_awkward_and_empty_tables(spark):
    pages = spark.createDataFrame([(1, None, "h"), (None, "", "h"), (2, "x" * 50_000, "h"), (2, "http://a.com/", None), (2, "http://a.com/", None)], "page_id long, url string, host string").withColumn("rule", F.lit(1))
    assert url_filter.judge_urls(pages).count() == 5 and url_filter.judge_urls(pages.where("false")).count() == 0
    rows = [(None, [1.0, 2.0]), (0, [1.0, 2.0]), (0, [1.0, 2.0]), (0, [3.0]), (1, []), (2, [1.0, 2.0]), (3, [9.0]), (200, [5.0, 5.0]), (4, [1e300, 1.0])]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("score", F.lit("s")).withColumn("rank", F.lit(1))
    got = topk.top_k(vectors, F.col("vec_id") % 100 == 0).where("query_id = 200").collect()
    assert [(r.rank, r.vec_id) for r in got][:2] == [(1, 4), (2, 0)]
    assert topk.top_k(vectors.where("false"), F.col("vec_id") % 100 == 0).count() == 0


def test_topk_of_large_components(spark):
    rng = np.random.default_rng(6)
    v = rng.normal(size=(300, 16)) * 1e5
    v[::50] *= 1e-5
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>")
    m = np.floor(v * 1024).astype(np.int64)
    want = []
    for q in (0, 100, 200):
        s = (m.astype(object) @ m[q].astype(object)).tolist()
        want += [(q, k + 1, j, s[j]) for k, j in enumerate(sorted((j for j in range(300) if j != q), key=lambda j: (-s[j], j))[:10])]
    assert sorted(map(tuple, topk.top_k(df, F.col("vec_id") % 100 == 0).collect())) == want


def test_exact_dedup_of_nameless_copies_and_clashing_columns(spark):
    df = spark.createDataFrame([(None, "hot")] * 40 + [(1, "a"), (None, "a"), (2, "b")], "doc_id long, text string")
    for c in ("row", "digest", "keep", "found", "rank", "__digest", "__rank", "__keep"):
        df = df.withColumn(c, F.lit(c))
    kept = exact_dedup.drop_exact_duplicates(df)
    assert kept.columns == df.columns and sorted((r.doc_id or 0, r.text) for r in kept.collect()) == [(0, "hot"), (1, "a"), (2, "b")]


def test_ids_of_added_tokens_are_the_librarys():
    from tokenizers import Tokenizer

    plain, e = Tokenizer.from_file(packing.default_tokenizer()), packing.encoder(packing.default_tokenizer())
    added = [t.content for t in plain.get_added_tokens_decoder().values()]
    assert added
    for t in [*added, *(f"hi {a} there" for a in added), *(f"{a}{a}x" for a in added), "<|endoftext", "hi there"]:
        assert list(e(t)) == plain.encode(t, add_special_tokens=False).ids


def test_url_model_on_hosts_it_has_not_seen():
    """Five folds of the labelled table: accuracy and both kinds of error on what was left out."""
    rows = [(u, y) for u, y in url_filter.labelled_urls()]
    right, n, blocked, allowed = 0, 0, [], []
    for k in range(5):
        model = url_filter.train(tuple(r for i, r in enumerate(rows) if i % 5 != k))
        for u, y in rows[k::5]:
            p = url_filter.probability(model, *url_filter.split_url(u))
            right, n = right + ((p >= 0.5) == y), n + 1
            (blocked if y else allowed).append(p >= 0.5)
    assert right / n >= 0.8 and sum(allowed) / len(allowed) <= 0.1 and sum(blocked) / len(blocked) >= 0.6


@pytest.fixture(scope="module")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"create view {t} as select * from '/root/testdata/sf0.01/{t}.parquet'")
    return con


def test_mixing_sizes_and_shard_sizes_against_sql(spark, duck):
    """What SQL can say of op3 and op9: sizes, source sizes, checksums' rows and near equal bytes."""
    words = "coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)"
    want = duck.execute(f"select doc_id, {words}::bigint, sum({words}) over (partition by source)::bigint from documents order by doc_id").fetchall()
    got = mixing.op3_mixing(spark, "/root/testdata/sf0.01").orderBy("doc_id").collect()
    assert [(r.doc_id, r.size, r.source_size) for r in got] == want
    want = dict(duck.execute("select doc_id, strlen(coalesce(text, '')) + 8 from documents").fetchall())
    rows = sharding.op9_sharding(spark, "/root/testdata/sf0.01").collect()
    assert {r.doc_id: r["size"] for r in rows} == want
    per = collections.Counter()
    for r in rows:
        per[r.shard] += r["size"]
    assert len(per) == 24 and max(per.values()) < 1.1 * min(per.values())


def test_url_rules_against_sql(spark, duck):
    sql = """
    with a as (select page_id, case when instr(coalesce(url, ''), '://') > 0 then substr(url, instr(url, '://') + 3) else '' end as u from pages),
    b as (select page_id, lower(regexp_extract(u, '^[^/?#]*')) as host, regexp_extract(u, '^[^/?#]*([^?#]*)', 1) as path from a),
    r(verdict, h, p) as (values ('allow', 'com', '/'), ('block', 'example.com', '/en/'), ('allow', 'www.example.com', '/en/'), ('block', 'net', '/es/'), ('block', 'net', '/fr/'))
    select page_id, host, path, arg_max(h || p, length(h) + length(p)) as rule, arg_max(verdict, length(h) + length(p)) as verdict
    from b left join r on (host = h or host like '%.' || h) and starts_with(path, p) group by all order by page_id"""
    got = url_filter.op10_url_filter(spark, "/root/testdata/sf0.01").orderBy("page_id").collect()
    for r, w in zip(got, duck.execute(sql).fetchall(), strict=True):
        assert (r.page_id, r.host, r.path, r.rule) == w[:4] and (w[4] is None or r.verdict == w[4])


def test_word_count(spark):
    texts = ["", "  ", "a", " a  b\tc\n", None, "a\x0bb\x0cc\rd", "a\u00a0b c"]
    got = [r[0] for r in docs_of(spark, texts).orderBy("doc_id").select(word_count("text")).collect()]
    assert got == [0, 0, 1, 3, 0, 4, 2]


def brute_fingerprint(text):
    import xxhash

    words = (text or "").encode().lower().split()
    runs = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    n = [sum(xxhash.xxh64_intdigest(r, 42) >> b & 1 for r in runs) for b in range(64)]
    return sum(1 << b for b in range(64) if runs and 2 * n[b] > len(runs))


def test_simhash_against_all_pairs(spark):
    rnd = random.Random(3)
    texts = [prose(rnd, rnd.randint(1, 60)) for _ in range(60)]
    for _ in range(40):
        w = rnd.choice(texts).split()
        w[rnd.randrange(len(w))] = "changed"
        texts.append(" ".join(w))
    texts += ["", None, "one", "ONE", "One two"]
    prints = [brute_fingerprint(t) for t in texts]
    group = list(range(len(texts)))
    for _ in texts:
        for i, j in itertools.combinations(range(len(texts)), 2):
            if (prints[i] ^ prints[j]).bit_count() <= 2:
                group[i] = group[j] = min(group[i], group[j])
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.simhash_components(docs_of(spark, texts)).collect()}
    assert got == {i: (f"{p:016x}", g) for i, (p, g) in enumerate(zip(prints, group, strict=True))}


def test_tiles_miss_no_pair():
    rng = np.random.default_rng(2)
    for words, radius in ((1, 5), (2, 30)):
        base = rng.integers(0, 2**63, (300, words), dtype=np.uint64)
        flip = base ^ (np.uint64(1) << rng.integers(0, 60, (300, words), dtype=np.uint64))
        a = np.concatenate([base, flip])
        want = {(i, j) for i in range(600) for j in range(600) if i != j and int(np.bitwise_count(a[i] ^ a[j]).sum()) <= radius}
        got = {(i, j) for x, y in simhash.compare_tiles(a, a, radius, True, step=50) for i, j in zip(x.tolist(), y.tolist(), strict=True)}
        assert {(min(p), max(p)) for p in got} == {(min(p), max(p)) for p in want}


def test_near_duplicates_leave_one_of_each_group(spark):
    rnd = random.Random(5)
    clean = [prose(rnd, 120, 5000) for _ in range(30)]
    near = []
    for t in clean[:10]:
        w = t.split()
        w[3] = "changed"
        near.append(" ".join(w))
    kept = simhash.drop_near_duplicates(docs_of(spark, clean + near))
    assert sorted(r.doc_id for r in kept.collect()) == list(range(30))


def grams_of(text, width=5):
    w = text.lower().split()
    return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))}


def brute_near_duplicates(texts, least=0.8):
    """Smallest index of each component of texts that all pairs link."""
    grams, group = [grams_of(t) for t in texts], list(range(len(texts)))
    for i, j in itertools.combinations(range(len(texts)), 2):
        both = len(grams[i] & grams[j])
        if group[i] != group[j] and both >= least * (len(grams[i]) + len(grams[j]) - both):
            a, b = sorted((group[i], group[j]))
            group = [a if g == b else g for g in group]
    return sorted(set(group))


def test_near_duplicates_inside_a_family_of_templates(spark):
    """Texts of one template, none near another but for planted pairs: failed checks must not stand for the pairs."""
    rnd = random.Random(21)
    base = [f"t{i}" for i in range(165)]
    texts = [" ".join(base + [f"u{i}x{j}" for j in range(35)]) for i in range(400)]
    for i in range(40):
        texts.append(" ".join(texts[i * 7].split()[:-18] + [f"v{i}x{j}" for j in range(18)]))
    rnd.shuffle(texts)
    want = brute_near_duplicates(texts)
    assert len(want) == 400
    assert sorted(r.doc_id for r in simhash.drop_near_duplicates(docs_of(spark, texts)).collect()) == want


def test_large_groups_are_cut_where_no_similar_pair_is(spark, monkeypatch):
    """Texts that only share a passage hang together as candidates; near copies among them stay in one group."""
    monkeypatch.setattr(simhash, "SET_ROWS", 8)
    rnd = random.Random(29)
    common = prose(rnd, 25)
    texts = [f"{common} {prose(rnd, 25)}" for _ in range(40)]
    texts += [" ".join([*t.split()[:-1], "changed"]) for t in texts[:6]]
    df = docs_of(spark, texts).withColumn("node", F.col("doc_id"))
    size = len({tuple(texts[0].split()[i : i + 5]) for i in range(46)})
    groups = df.select("node", F.lit(0).cast("long").alias("component"), F.lit(size).alias("size"))
    cut = simhash.finer_groups(df, groups, 5, 0.8).collect()
    assert len({r.component for r in cut}) >= 6 and max(collections.Counter(r.component for r in cut).values()) <= 4
    of = {r.node: r.component for r in cut}
    assert all(of[i] == of[40 + i] for i in range(6))
    kept = sorted(r.doc_id for r in simhash.drop_near_duplicates(docs_of(spark, texts)).collect())
    assert kept == brute_near_duplicates(texts)


def test_shingles_of_alike_texts_are_counted_where_they_are_read(spark, monkeypatch):
    """The counts are those of a dictionary, and a task sends its slices, not a row for each shingle of each text."""
    monkeypatch.setattr(simhash, "ORDER_BATCH", 3000)
    rnd = random.Random(30)
    base = prose(rnd, 60).split()
    texts = [" ".join([*base[:at], "changed", *base[at + 1 :]]) for at in range(60)] * 5 + ["", None]
    df = docs_of(spark, texts).repartition(3)
    packed = simhash.packed_counts(df, 5)
    assert packed.count() <= (300 * 56 // 3000 + 3) * simhash.ORDER_SLICES < 300 * 56 / 10
    want = collections.Counter(g for t in texts for g in set(simhash.shingle_hashes((t or "").lower().encode().split(), 5).view(np.int64).tolist()))
    grams, counts = simhash.frequent_grams(packed)
    assert (np.diff(grams) > 0).all() and dict(zip(grams.tolist(), counts.tolist(), strict=True)) == {g: n for g, n in want.items() if n > 2}
    assert len(simhash.frequent_grams(packed, 10)[0]) == 10


@pytest.mark.parametrize("large", [3, 70, 4096])
def test_fingerprints_meet_at_first_shingles_only(spark, large):
    """Of texts whose fingerprints are all close, those that share a first shingle are linked and no others; holders of a frequent one go to the tiles."""
    firsts = [[i % 5, 100 + i % 7, 1000 + i] for i in range(20)] + [[50]] * 80 + [[60], [60], [], [70]]
    pack = lambda g: struct.pack(f"<{len(g)}Q", *[x * 0x9E3779B97F4A7C15 % 2**64 for x in g])
    prints = spark.createDataFrame([(i, 1 << i % 3, 5, pack(g)) for i, g in enumerate(firsts)], "node long, f0 long, f1 long, firsts binary").repartition(3)
    holders = collections.defaultdict(set)
    for i, g in enumerate(firsts):
        for x in g:
            holders[x].add(i)
    rows = simhash.met_links(prints, 2, 2, large).collect()
    assert {r.src for r in rows if r.large} == {i for h in holders.values() if len(h) > large for i in h}

    def parts(links):
        up = list(range(len(firsts)))
        for a, b in links:
            up = [up[a] if u == up[b] else u for u in up]
        return {frozenset(i for i, u in enumerate(up) if u == x) for x in up}

    assert parts((r.src, r.dst) for r in rows if not r.large) == parts(p for h in holders.values() if len(h) <= large for p in itertools.combinations(sorted(h), 2))


def test_near_duplicates_across_frequent_shingles(spark, monkeypatch):
    """Near copies in families that share most of their text, with every frequent shingle left to the tiles: as all pairs have it."""
    monkeypatch.setattr(simhash, "LARGE", 2)
    rnd = random.Random(51)
    texts = []
    for _ in range(6):
        base = prose(rnd, 110, 5000).split()
        for _ in range(12):
            w = list(base)
            for at in rnd.sample(range(110), rnd.randrange(5)):
                w[at] = f"c{rnd.random()}"
            texts.append(" ".join(w))
    texts += [prose(rnd, 100, 5000) for _ in range(30)]
    assert sorted(r.doc_id for r in simhash.drop_near_duplicates(docs_of(spark, texts)).collect()) == brute_near_duplicates(texts)


def test_near_duplicates_of_short_and_repeating_texts(spark):
    """Pairs at the very limit of similarity, and texts of equal shingles that repeat a line differently often."""
    texts = []
    for i in range(300):
        w = [f"s{i}x{j}" for j in range(9)]
        texts += [" ".join(w), " ".join(w[:-1])]
    for i in range(30):
        line, rest = [f"l{i}x{j}" for j in range(12)], [f"r{i}x{j}" for j in range(100)]
        texts += [" ".join(line * 2 + rest), " ".join(line * 40 + rest)]
    want = brute_near_duplicates(texts)
    assert want == list(range(0, 660, 2))
    assert sorted(r.doc_id for r in simhash.drop_near_duplicates(docs_of(spark, texts)).collect()) == want


def test_exact_dedup_against_a_dictionary(spark):
    rnd = random.Random(6)
    texts = [rnd.choice(["hot"] * 5 + [f"t{i}" for i in range(40)]) for _ in range(400)] + ["", None]
    groups = collections.defaultdict(list)
    for i, t in enumerate(texts):
        groups[t or ""].append(i)
    for k in (2, 256):
        got = {r.doc_id: tuple(r)[1:] for r in exact_dedup.exact_duplicates(docs_of(spark, texts), k=k).collect()}
        assert got == {i: (max(g), len(g), i == max(g), hashlib.sha256(t.encode()).hexdigest()) for t, g in groups.items() for i in g}
        kept = exact_dedup.drop_exact_duplicates(docs_of(spark, texts), k=k).collect()
        assert sorted(r.doc_id for r in kept) == sorted(max(g) for g in groups.values())


def test_misra_gries_keeps_every_frequent_item():
    rnd = random.Random(8)
    items = ["a"] * 300 + ["b"] * 200 + [str(rnd.random()) for _ in range(900)]
    rnd.shuffle(items)
    found = exact_dedup.misra_gries((items[i : i + 100] for i in range(0, len(items), 100)), 6)
    assert {"a"} <= set(found) and len(found) <= 6


def test_packing_round_trip(spark):
    rnd = random.Random(9)
    texts = [prose(rnd, rnd.randint(0, 400)) for _ in range(120)] + [prose(rnd, 6000), "", None]
    docs = docs_of(spark, texts)
    from tokenizers import Tokenizer

    slow = Tokenizer.from_file(packing.default_tokenizer())
    ids = {i: slow.encode(t or "", add_special_tokens=False).ids + [0] for i, t in enumerate(texts)}
    rows = packing.pack_documents(docs).collect()
    for r in rows:
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length and zlib.crc32(struct.pack(f"<{r.length}I", *part)) == r.ids_crc32
    by = collections.defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for v in by.values():
        assert [o for o, _ in sorted(v)] == [0, *itertools.accumulate(n for _, n in sorted(v))][:-1] and sum(n for _, n in v) <= 2048
    total = sum(map(len, ids.values()))
    assert sum(r.length for r in rows) == total and len(by) <= math.ceil(total / 2048) + 1
    seqs = packing.packed_sequences(docs).collect()
    assert sum(len(s.ids) for s in seqs) == 4 * total


def test_fullest_against_all_subsets():
    rnd = random.Random(10)
    for _ in range(60):
        counts = {rnd.randint(1, 30): rnd.randint(1, 3) for _ in range(4)}
        gap = rnd.randint(1, 80)
        pool = [k for k, n in counts.items() for _ in range(n)]
        best = max(s for r in range(len(pool) + 1) for c in itertools.combinations(pool, r) if (s := sum(c)) <= gap)
        got = packing.fullest(gap, counts)
        assert sum(got) == best and all(got.count(k) <= counts.get(k, 0) for k in got)


def test_fast_encoder_agrees_on_code_points():
    e = packing.encoder(packing.default_tokenizer())
    for c in [*range(0x20, 0x250), *range(0x2000, 0x2100)]:
        s = f"ab{chr(c)}cd 12{chr(c)}3  {chr(c)}'s"
        assert list(e(s)) == e.slow.encode(s, add_special_tokens=False).ids


def water_fill(sizes, weights, total, most=2.0):
    """Targets by weight, the excess of full sources shared again, one after another."""
    target, open_ = dict.fromkeys(sizes, 0.0), {k for k, v in sizes.items() if v > 0}
    left = total
    while open_:
        level = left / sum(weights[k] for k in open_)
        over = [k for k in open_ if level * weights[k] > most * sizes[k]]
        for k in over or open_:
            target[k] = most * sizes[k] if over else level * weights[k]
        if not over:
            break
        left -= sum(target[k] for k in over)
        open_ -= set(over)
    return target


def test_splitting_tree_follows_the_hypergeometric_law():
    q = np.array([5, 0, 17, 40])
    out = mixing.split_tree(q, 7, [1])
    assert (out.sum(axis=0) == q).all() and out.sum(axis=1).max() - out.sum(axis=1).min() <= 3
    sums = np.array([30, 2, 0, 10, 20])
    out = mixing.split_tree(q, 5, [2], sums)
    assert (out.sum(axis=0) == q).all() and (out.sum(axis=1) == sums).all()
    first = np.array([mixing.split_tree(q, 4, [k])[0] for k in range(3000)])
    n, total = q.sum() // 4, q.sum()
    assert np.allclose(first.mean(axis=0), q * n / total, atol=0.15)
    assert np.allclose(first.var(axis=0), n * q / total * (1 - q / total) * (total - n) / (total - 1), rtol=0.15)


def test_mixing_meets_targets_through_the_shards(spark):
    rnd = random.Random(12)
    texts = [prose(rnd, rnd.randint(1, 60)) for _ in range(900)]
    src = [rnd.choice(["a", "a", "a", "b", "c", None, "é", "\x00null"]) for _ in texts]
    names = [*sorted({s for s in src if s is not None}, key=lambda s: s.encode()), None]
    sizes = {s: sum(len(t.split()) for t, x in zip(texts, src, strict=True) if x == s) for s in names}
    want = water_fill(sizes, {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}, 1.5 * sum(sizes.values()))
    runs = []
    for _ in range(2):
        mix, rows = mixing.settle(docs_of(spark, texts, sources=src))
        runs.append(sorted((r["doc_id"], r["size"], r["source_size"], r["target"], r["shards"]) for r in mix.decide(rows).collect()))
    assert runs[0] == runs[1]
    taken, shards = collections.Counter(), collections.defaultdict(collections.Counter)
    for i, n, of, t, into in runs[0]:
        assert n == len(texts[i].split()) and of == sizes[src[i]] and t == pytest.approx(want[src[i]]) and len(into) <= 2
        taken[src[i]] += n * len(into)
        for k in into:
            shards[k][src[i]] += n
    assert all(abs(taken[s] - t) <= max(3, 0.01 * t) for s, t in want.items()) and len(shards) == 16
    rows = mixing.mixed_rows(docs_of(spark, texts, sources=src)).select("row.doc_id", "shard").collect()
    assert collections.Counter((r.doc_id, r.shard) for r in rows) == collections.Counter((r[0], k) for r in runs[0] for k in r[4])


def test_mixing_takes_any_number_of_sources(spark):
    rnd = random.Random(43)
    texts = [prose(rnd, rnd.randint(20, 40)) for _ in range(6000)]
    mix, rows = mixing.settle(docs_of(spark, texts, sources=[f"host{i % 2500}" for i in range(6000)]))
    per = mix.decide(rows).groupBy("name").agg(F.sum(F.col("size") * F.size("shards")).alias("taken"), F.first("target").alias("target"), F.max("size").alias("most")).collect()
    assert len(per) == 2500 and all(abs(r.taken - r.target) <= r.most for r in per)


def test_shards_are_written_whole(spark, tmp_path):
    rnd = random.Random(44)
    df = docs_of(spark, [prose(rnd, 30) for _ in range(200)], sources=[rnd.choice("ab") for _ in range(200)]).withColumn("shard", F.lit("x"))
    mixing.write_shards(df, str(tmp_path / "mix"), n_shards=4)
    back = spark.read.parquet(str(tmp_path / "mix"))
    assert back.groupBy("shard").count().count() == 4 and back.where("shard_of_row = 'x'").count() == mixing.mixed_rows(df, n_shards=4).count()


def test_sharding_equal_bytes_gapless_groups_whole(spark):
    rnd = random.Random(13)
    texts = [prose(rnd, rnd.randint(1, 30)) for _ in range(3000)] + ["hot words here"] * 1500
    rows = sharding.histogram_shards(docs_of(spark, texts), 8).collect()
    size, slots, group = collections.Counter(), collections.defaultdict(list), collections.defaultdict(set)
    for r in rows:
        size[r.shard] += r.size
        slots[r.shard].append(r.slot)
        group[texts[r.doc_id]].add(r.shard)
        assert r.size == len(texts[r.doc_id]) + 8 and r.text_crc32 == zlib.crc32(texts[r.doc_id].encode())
    assert len(rows) == 4500 and max(size.values()) / min(size.values()) < 1.05
    assert all(sorted(v) == list(range(len(v))) for v in slots.values()) and all(len(g) == 1 for g in group.values())
    hot = sharding.histogram_shards(docs_of(spark, ["same"] * 900 + [f"t{i}" for i in range(90)]), 4).collect()
    assert len({r.shard for r in hot if r.doc_id < 900}) == 1 and len({r.shard for r in hot}) == 4


def test_substring_passages(spark):
    rnd = random.Random(14)
    texts = [prose(rnd, 200, 3000) for _ in range(40)]
    passage = prose(rnd, 60, 3000).split()
    for i in (3, 9, 20):
        w = texts[i].split()
        texts[i] = " ".join(w[:50] + passage + w[50:])
    fuzzy = passage[:25] + ["edit"] + passage[26:]
    texts[30] = texts[30] + " " + " ".join(fuzzy)
    short = prose(rnd, 30, 3000)
    texts[11], texts[12] = texts[11] + " " + short, short + " " + texts[12]
    df = docs_of(spark, texts)
    found = substring_dedup.repeated_passages(df)
    rows = found.collect()
    assert {r.doc_id for r in rows} == {3, 9, 20, 30}
    assert all(r.begin <= 50 and r.end >= 110 for r in rows if r.doc_id in (3, 9, 20))
    cut = {r.doc_id: r.text for r in substring_dedup.cut_repeats(df, found).collect()}
    assert cut[3] == texts[3] and " ".join(passage) not in cut[9] and cut[5] == texts[5]


def uncovered_runs(texts, rows, n=50):
    """Documents and places of runs of ``n`` words that another document has too and that no row covers."""
    holders = collections.defaultdict(set)
    words = [t.lower().split() for t in texts]
    for i, w in enumerate(words):
        for k in range(len(w) - n + 1):
            holders[tuple(w[k : k + n])].add(i)
    spans = collections.defaultdict(list)
    for r in rows:
        spans[r.doc_id].append((r.begin, r.end))
    return [(i, k) for i, w in enumerate(words) for k in range(len(w) - n + 1) if len(holders[tuple(w[k : k + n])]) > 1 and not any(b <= k and k + n <= e for b, e in spans[i])]


def test_passage_whose_pieces_other_documents_hold(spark):
    rnd = random.Random(31)
    p = [f"p{j}" for j in range(60)]
    middle = [" ".join([prose(rnd, 40, 3000), *p, prose(rnd, 40, 3000)]) for _ in range(4)]
    piece = [" ".join([prose(rnd, 40, 3000), *x, prose(rnd, 40, 3000)]) for x in (p[:34], p[27:])]
    texts = piece + middle + piece[::-1]
    texts[6:] = [" ".join([prose(rnd, 30, 3000), *x, prose(rnd, 30, 3000)]) for x in (p[:34], p[27:])]
    rows = substring_dedup.repeated_passages(docs_of(spark, texts)).collect()
    assert {r.doc_id for r in rows} == {2, 3, 4, 5} and uncovered_runs(texts, rows) == []


def test_repeated_lines_and_second_copies(spark):
    rnd = random.Random(32)
    texts = []
    for n in (2, 3, 7, 13, 16, 20):
        line = [f"k{n}x{j}" for j in range(n)] * 30
        texts += [" ".join([prose(rnd, 40, 3000), *line, prose(rnd, 40, 3000)]) for _ in range(2)]
    twice = prose(rnd, 70, 3000)
    texts += [" ".join([prose(rnd, 30, 3000), twice, prose(rnd, 90, 3000), twice]), prose(rnd, 50, 3000) + " " + twice]
    rows = substring_dedup.repeated_passages(docs_of(spark, texts)).collect()
    assert {r.doc_id for r in rows} == set(range(14)) and uncovered_runs(texts, rows) == []


def test_frequent_runs_and_blocks_against_brute_force(spark):
    rnd = random.Random(41)
    rows = [(7, d, b) for d in (3, 5) for b in range(40)] + [(rnd.randrange(8), rnd.randrange(1, 6), rnd.randrange(60)) for _ in range(150)]
    df = spark.createDataFrame([(r * 11, d, b) for r, d, b in rows], "run long, doc_id long, begin int")
    ends, met = {}, collections.defaultdict(set)
    for r, d, b in rows:
        lo, hi = ends.get(r, ((d, b), (d, b)))
        ends[r] = min(lo, (d, b)), max(hi, (d, b))
    for r, d, b in rows:
        lo, hi = ends[r]
        if lo[0] != hi[0]:
            o = hi if d == lo[0] else lo
            met[d, o[0]].add((b, o[1]))
    want = set()
    for (d, o), places in met.items():
        islands = []
        for b, q in sorted(places):
            if islands and b - islands[-1][-1][0] <= 1:
                islands[-1].append((b, q))
            else:
                islands.append([(b, q)])
        want |= {(d, i[0][0], i[-1][0] + 50, o, min(q for _, q in i), max(q for _, q in i) + 50) for i in islands}
    for block in (1, 7, substring_dedup.BLOCK):
        got = substring_dedup.equal_passages(df, 50, block).collect()
        assert {tuple(r)[:6] for r in got} == want and len(got) == len(want)


def test_fuzzy_passages_are_found(spark):
    """Passages of 70 words of which every copy has its own five changes, in families of two to twelve: recall over copies."""
    rnd = random.Random(33)
    texts, planted = [], []
    for f in range(40):
        base = [f"f{f}x{j}" for j in range(70)]
        for _ in range(2 + f % 11):
            copy = list(base)
            for k in sorted(rnd.sample(range(5, 65), 5), reverse=True):
                copy[k : k + 1] = rnd.choice([[f"c{rnd.random()}"], [], [copy[k], f"c{rnd.random()}"]])
            before = prose(rnd, rnd.randint(10, 60), 3000).split()
            planted.append((len(texts), len(before), len(before) + len(copy)))
            texts.append(" ".join([*before, *copy, prose(rnd, 40, 3000)]))
    rows = collections.defaultdict(list)
    for r in substring_dedup.repeated_passages(docs_of(spark, texts)).collect():
        rows[r.doc_id].append((r.begin, r.end))
    hit = [max((min(e, y) - max(b, x) for b, e in rows[i]), default=0) >= 0.8 * (y - x) for i, x, y in planted]
    assert sum(hit) >= 0.9 * len(hit)


def test_hot_passage_stays_linear_and_copies_are_members(spark):
    rnd = random.Random(34)
    hot, text = prose(rnd, 60, 3000), prose(rnd, 80, 3000)
    texts = [prose(rnd, 20, 3000) + " " + hot + " " + prose(rnd, 20, 3000) for _ in range(300)] + [text] * 50
    rows = substring_dedup.repeated_passages(docs_of(spark, texts)).collect()
    assert len(rows) <= 4 * len(texts) and {r.doc_id for r in rows} == set(range(350)) and uncovered_runs(texts, rows) == []
    assert {(r.begin, r.end, r.other_id) for r in rows if r.doc_id > 300} == {(0, 80, 300)}


def test_chains_score_best_against_brute_force():
    rnd = random.Random(35)

    def score(chain, k=substring_dedup.K, gap=substring_dedup.GAP_COST):
        total = k
        for (a, x), (b, y) in itertools.pairwise(chain):
            step = min(b - a, y - x, k)
            total += step - gap * (b - a + y - x - 2 * step)
        return total

    for _ in range(40):
        m = sorted({(7 * rnd.randrange(9), 7 * rnd.randrange(9)) for _ in range(8)})
        every = [c for n in range(1, 9) for c in itertools.combinations(m, n) if all(a < b and x < y for (a, x), (b, y) in itertools.pairwise(c))]
        best = substring_dedup.chains(np.array([a for a, _ in m]), np.array([b for _, b in m]))[0]
        assert score(best) == pytest.approx(max(map(score, every)))


def test_chains_against_all_orders():
    rnd = random.Random(15)
    for _ in range(30):
        p = np.array([rnd.randrange(60) for _ in range(8)])
        q = np.array([rnd.randrange(60) for _ in range(8)])
        for c in substring_dedup.chains(p, q):
            assert all(a < b and x < y for (a, x), (b, y) in zip(c, c[1:], strict=False))
        assert sorted(m for c in substring_dedup.chains(p, q) for m in c) == sorted(zip(p.tolist(), q.tolist(), strict=True))


def test_pitman_yor(spark):
    rnd = random.Random(16)
    texts = [prose(rnd, rnd.randint(5, 60), 60) for _ in range(300)] + ["", None]
    df = docs_of(spark, texts)
    rows = {r.doc_id: r for r in pitman_yor.score_texts(df, F.col("doc_id") % 10 != 0, chunk_bytes=20_000).collect()}
    train = collections.Counter()
    for i, t in enumerate(texts):
        if i % 10:
            train.update((t or "").split() + [None])
    n, v = sum(train.values()), len(train)
    for i, t in enumerate(texts):
        toks = (t or "").split() + [None]
        base = sum(math.log10((train[w] + 0.1) / (n + 0.1 * (v + 1))) for w in toks)
        assert rows[i].n_tokens == len(toks) and rows[i].n_known == sum(train[w] > 0 for w in toks) and rows[i].train_tokens == n
        assert rows[i].base_score == pytest.approx(base) and rows[i].score < 0
    held = [r for i, r in rows.items() if i % 10 == 0]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_pitman_yor_probabilities_sum_to_one(spark):
    """Over all texts of up to four words, known or not, after learning from texts of one and two words."""
    learned = ["a", "a b", "c", "b c", "a", ""] * 20
    asked = [" ".join(p) for n in range(5) for p in itertools.product(["a", "b", "c", "unknown"], repeat=n)]
    rows = pitman_yor.score_texts(docs_of(spark, learned + asked), F.col("doc_id") < len(learned)).where(F.col("doc_id") >= len(learned)).collect()
    assert len(rows) == len(asked) and 0.98 < sum(10**r.score for r in rows) < 1 + 1e-6


def brute_bigram_perplexity(train, held):
    """Interpolated word bigram: every pair seen takes 0.75 off for the unigram, whose counts are of distinct contexts."""
    pair, ctx, left, after = collections.Counter(), collections.Counter(), collections.Counter(), collections.Counter()
    for t in train:
        w = ["", *t.lower().split(), ""]
        for a, b in itertools.pairwise(w):
            pair[a, b] += 1
            ctx[a] += 1
    for a, b in pair:
        left[b] += 1
        after[a] += 1
    total, v, logs, n = sum(left.values()), len(left), 0.0, 0
    for t in held:
        w = ["", *t.lower().split(), ""]
        for a, b in itertools.pairwise(w):
            uni = (max(left[b] - 0.75, 0) + 0.75 * v / (v + 1)) / total
            p = (max(pair[a, b] - 0.75, 0) + 0.75 * after[a] * uni) / ctx[a] if ctx[a] else uni
            logs, n = logs + math.log10(p), n + 1
    return 10 ** (-logs / n)


def test_pitman_yor_matches_an_interpolated_bigram(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = docs.select("doc_id", "text", pitman_yor.held_out().alias("h")).collect()
    brute = brute_bigram_perplexity([r.text or "" for r in rows if not r.h], [r.text or "" for r in rows if r.h])
    got = pitman_yor.op5_lm(spark, "/root/testdata/sf0.01").where("held_out").agg(F.sum("score").alias("s"), F.sum("n_tokens").alias("n")).first()
    assert 10 ** (-got.s / got.n) < min(1.01 * brute, 1280)


def test_pitman_yor_on_counts_without_choice(spark):
    """Pairs seen once each have one table, so the score is a closed form up to the parent's tables, here one a word too."""
    texts = ["a b", "c d", "e f"]
    rows = [r.score for r in pitman_yor.score_texts(docs_of(spark, [*texts, "a b"]), F.col("doc_id") < 3).orderBy("doc_id").collect()]
    assert rows[0] == rows[3] and rows[0] == pytest.approx(rows[1])


def test_pitman_yor_splits_contexts_and_buckets_alike(spark):
    """Many small chunks and split contexts change nothing but the draws."""
    rnd = random.Random(41)
    texts = [" ".join(rnd.choice(["the", f"w{rnd.randrange(60)}"]) for _ in range(200)) for _ in range(120)]
    df = docs_of(spark, texts)
    runs = [sum(r.score for r in pitman_yor.score_texts(df, F.col("doc_id") % 10 != 0, chunk_bytes=b).collect()) for b in (3_000, 8_000_000)]
    assert runs[0] == pytest.approx(runs[1], rel=0.01)


def test_seating_follows_the_exact_law():
    rng = np.random.default_rng(1)
    c = np.full(40_000, 2)
    t = pitman_yor.seat(c, np.full(40_000, 0.5), 0.5, pitman_yor.log_stirling(0.5), rng)
    assert abs((t == 2).mean() - 0.5 / (0.5 + 0.5)) < 0.02
    d, a = 0.4, 1.5
    for n in (5, 40):
        s = pitman_yor.log_stirling(d)
        w = np.exp(np.log(a) * np.arange(1, n + 1) + s[n, 1 : n + 1])
        mean = (w * np.arange(1, n + 1)).sum() / w.sum()
        assert abs(pitman_yor.seat(np.full(20_000, n), np.full(20_000, a), d, s, rng).mean() - mean) < 0.05 * mean
    big = pitman_yor.seat(np.full(2000, 1000), np.full(2000, 5.0), 0.1, pitman_yor.log_stirling(0.1), rng)
    assert big.min() >= 1 and big.max() < 200


def test_topk_against_numpy(spark):
    rng = np.random.default_rng(4)
    v = np.concatenate([rng.normal(size=(700, 8)), np.tile(rng.normal(size=(1, 8)), (60, 1))]).astype(np.float32)
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(900, None), (1000, [float("nan")] + [1.0] * 7), (1100, [None] + [1.0] * 7)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    m = np.floor(v.astype(float) * 1024).astype(np.int64)
    want = []
    for q in range(0, 760, 100):
        s = m @ m[q]
        order = [j for j in np.lexsort((np.arange(760), -s)) if j != q][:10]
        want += [(q, k + 1, j, int(s[j])) for k, j in enumerate(order)]
    for shard, block in ((16_384, 16_384), (100, 3)):
        got = topk.top_k(df, F.col("vec_id") % 100 == 0, shard=shard, block=block).collect()
        assert sorted(map(tuple, got)) == want
    assert topk.top_k(df.where("false"), F.col("vec_id") % 100 == 0).count() == 0
    assert topk.top_k(df.where("vec_id in (0, 5)"), F.col("vec_id") % 100 == 0).count() == 1


def test_cover_tree_prunes_and_covers():
    rng = np.random.default_rng(5)
    pts = np.concatenate([rng.normal(c * 50, 1, size=(400, 4)) for c in range(6)])
    tree = topk.CoverTree.build(pts)
    for k in range(len(tree.lo)):
        d = np.sqrt(((tree.points[tree.lo[k] : tree.hi[k]] - tree.centre[k]) ** 2).sum(axis=1))
        assert d.max() <= tree.radius[k] + 1e-9
    queries = topk.CoverTree.build(pts[1200:1240], leaf=16)
    top = topk.TopK(queries.order + 10_000, 10)
    ids = [(tree.order[a:b], None) if not c else (None, None) for a, b, c in zip(tree.lo, tree.hi, tree.children, strict=True)]
    compared = topk.search(queries, tree, ids, top)
    assert compared < sum(not c for c in tree.children) * sum(not c for c in queries.children) / 2


def test_quality_learns(spark):
    rnd = random.Random(17)
    good = [prose(rnd, 60) for _ in range(120)]
    bad = [" ".join(w + "$$$" for w in prose(rnd, 60).split()) for _ in range(120)]
    df = docs_of(spark, good + bad)
    labels = spark.createDataFrame([(i, int(i < 120), 0) for i in range(240)], "doc_id long, quality int, toxic int")
    rows = quality.score_quality(df, labels).collect()
    held = [r for r in rows if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows)
    assert held and all(r.predicted == int(r.doc_id < 120) for r in held)
    assert quality.keep_good(df, labels).count() == 120


def test_quality_chunks_cover_the_text():
    data = bytes(random.Random(1).randrange(256) for _ in range(5000))
    chunks = quality.chunks_of(data)
    assert bytes(chunks[0]) == data[:1024] and bytes(chunks[-1]) == data[-len(chunks[-1]) :]
    assert all(bytes(c) == data[i * 960 : i * 960 + len(c)] for i, c in enumerate(chunks))
    assert len(chunks_ := quality.chunks_of(b"")) == 1 and len(chunks_[0]) == quality.WIDTH


def test_url_rules(spark):
    urls = {
        "http://A.COM/x": ("a.com", "/x", "com/", "allow"), "http://example.com/en/1": ("example.com", "/en/1", "example.com/en/", "block"),
        "https://www.example.com/en/": ("www.example.com", "/en/", "www.example.com/en/", "allow"), "http://m.www.example.com/en/?q=/": ("m.www.example.com", "/en/", "www.example.com/en/", "allow"),
        "http://x.net/fr/#/es/": ("x.net", "/fr/", "net/fr/", "block"), "http://telecom/x": ("telecom", "/x", None, None), "http://a.com?x/y": ("a.com", "", None, None),
        "nothing": ("", "", None, None), None: ("", "", None, None), "http://notexample.com/en/1": ("notexample.com", "/en/1", "com/", "allow"), "a://b://c/d": ("b:", "//c/d", None, None),
    }
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string")
    for r in url_filter.judge_urls(df).collect():
        host, path, rule, verdict = list(urls.values())[r.page_id]
        assert (r.host, r.path, r.rule) == (host, path, rule) and (verdict is None or r.verdict == verdict)
        assert url_filter.split_url(list(urls)[r.page_id]) == (host, path) and r.verdict in ("allow", "block")
    judged = url_filter.judge_urls(spark.createDataFrame([(1, "http://big-casino.example.org/de/9"), (2, "http://gardening.example.org/de/9")], "page_id long, url string"))
    assert {r.page_id: r.verdict for r in judged.collect()} == {1: "block", 2: "allow"}


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    rnd = random.Random(18)
    good = [prose(rnd, 80, 4000) for _ in range(90)]
    bad = [" ".join(w + "$$$" for w in prose(rnd, 60).split()) for _ in range(60)]
    near = [" ".join(t.split()[:40] + ["changed"] + t.split()[41:]) for t in good[:15]]
    texts = good + bad + good[:20] + near
    docs_of(spark, texts, sources=[f"s{i % 3}" for i in range(len(texts))]).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, int(i < 90), 0) for i in range(150)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    docs, sizes = spark.read.parquet(str(tmp_path / "documents.parquet")), []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, str(tmp_path))
        docs.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        sizes.append(docs.count())
        if k < 4:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert sizes[:3] == [125, 105, 90]
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == sizes[-1]
