"""The training-data operators against brute force, the libraries, and their edge cases."""

import random
import time
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from skyfront.llm import automaton, common, exact_dedup, language_id, near_copies, packing, pieces_codec, sharding, simhash, token_counts, toxicity, url_filter, vector_dedup
from skyfront.llm.queries import queries, tokenizer_file
from skyfront.llm.word_ids import WordIds

SF = "/root/testdata/sf0.001"
ODD = [None, "", " ", "\t\n", "a", "héllo wörld", "x" * 3000, "don't  stop\n\n'tis  'REally'll 're r", "İstanbul ΣΑΣ ﬁ ½ ²", "<|endoftext|>mid<|endoftext|>", "naïve\u0301 e\u0301", "日本語 テキスト 😀", "12,345.67 a_b __ --", "\u00a0nb\u2003sp \u0085", "\x1c\x1d sep", "a\0b", "▁mark ▁▁", "   three   spaces   ", "'s't'd'll've're'r'v'l ''s !'s"]


def odd(spark, extra="shard string, size int, `a.b` int, LANG_PRED int"):
    """Odd texts, each row twice, with null ids and columns that clash."""
    rows = [(i if i % 7 else None, t, "en", None, "z", 1, 2, 3) for i, t in enumerate(ODD)] * 2
    return spark.createDataFrame(rows, f"doc_id long, text string, lang string, source string, {extra}").coalesce(1)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] or "" for r in docs.select("doc_id", "text").collect()}


# -- sharding
def test_fisher_yates_is_a_permutation_and_uniform():
    assert sorted(sharding.fisher_yates(1000, 1, 2)) == list(range(1000))
    first = [sharding.fisher_yates(4, s, 0)[0] for s in range(4000)]
    assert max(np.bincount(first)) < 1150 and min(np.bincount(first)) > 850


def check_shards(out, n, shards):
    by = {}
    for r in out:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert sum(map(len, by.values())) == n
    sizes = [len(by.get(k, [])) for k in range(shards)]
    assert max(sizes) - min(sizes) <= 1
    assert all(sorted(v) == list(range(len(v))) for v in by.values())


def test_shards(spark, docs):
    out = sharding.shuffle_into_shards(docs, 16, bucket_bytes=50_000)
    rows = out.collect()
    check_shards(rows, docs.count(), 16)
    assert sorted((r["doc_id"], r["text"]) for r in rows) == sorted((r["doc_id"], r["text"]) for r in docs.collect())
    again = {(r["doc_id"]): (r["shard"], r["slot"]) for r in sharding.shuffle_into_shards(docs.repartition(3), 16, bucket_bytes=50_000).collect()}
    assert again == {r["doc_id"]: (r["shard"], r["slot"]) for r in rows}  # the seed decides, not the layout


def test_shards_of_a_hot_row_and_of_nothing(spark):
    df = spark.createDataFrame([(1, "same text here")] * 500 + [(i, f"t{i}") for i in range(100)], "doc_id long, text string")
    check_shards(sharding.shuffle_into_shards(df, 7, bucket_bytes=400).collect(), 600, 7)
    assert sharding.shuffle_into_shards(df.limit(0), 4).count() == 0
    check_shards(sharding.shuffle_into_shards(odd(spark), 3).collect(), 2 * len(ODD), 3)


# -- exact duplicates
def test_exact_duplicates(spark):
    df = odd(spark)
    out = exact_dedup.exact_duplicates(df).collect()
    groups = {}
    import re

    for i, r in enumerate(df.collect()):
        groups.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", r["text"] or ""), []).append((r["doc_id"] is None, r["doc_id"] or 0, i))
    by = {r["__rid"]: r for r in out}
    assert len(by) == 2 * len(ODD) and sum(r["kept"] for r in out) == len(groups)
    for g in groups.values():
        low = min(g)
        for _, _, i in g:
            assert by[i]["group_size"] == len(g) and by[i]["kept"] == (i == low[2]) and (by[i]["keep_id"] or 0) == low[1]
    assert exact_dedup.exact_duplicates(df.limit(0)).count() == 0
    assert exact_dedup.drop_exact_duplicates(df).columns == df.columns


@pytest.mark.parametrize("most", [200_000, 0])  # as literals, and joined
def test_colliding_chunk_hashes_are_told_apart(spark, docs, most):
    weak = lambda x: F.pmod(F.xxhash64(x), F.lit(5)).cast("long")
    few = docs.limit(40).unionByName(docs.limit(5)).withColumn("doc_id", F.monotonically_increasing_id())
    few = common.cut(few)
    a = {(r["doc_id"], r["keep_id"], r["group_size"]) for r in exact_dedup.exact_duplicates(few, chunk_hash=weak, most_collisions=most).collect()}
    b = {(r["doc_id"], r["keep_id"], r["group_size"]) for r in exact_dedup.exact_duplicates(few).collect()}
    assert a == b


# -- SimHash
def slow_fingerprint(text):
    w = text.encode().lower().split()
    s = [b" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
    h = [xxhash.xxh64_intdigest(x, 42) for x in s]
    return sum((2 * sum(x >> k & 1 for x in h) > len(h)) << k for k in range(64)) if h else 0


def test_fingerprints(texts):
    for t in [*list(texts.values())[:40], *[x or "" for x in ODD]]:
        assert simhash.fingerprint(t.encode()) == slow_fingerprint(t)


def test_golay_code_is_perfect():
    syndrome, errors = simhash.golay_tables()
    assert len(set(syndrome[[sum(1 << b for b in e) for k in range(4) for e in __import__("itertools").combinations(range(23), k)]])) == 2048
    rng = np.random.default_rng(1)
    w = rng.integers(0, 1 << 23, 2000)
    for flips in (0, 1, 2):
        v = w.copy()
        for i in range(len(v)):
            for b in rng.choice(23, flips, replace=False):
                v[i] ^= 1 << b
        a, b = simhash.fuzzy_keys(w), simhash.fuzzy_keys(v)
        assert (a[:, :, None] == b[:, None, :]).any(axis=(1, 2)).all()


def test_any_two_within_four_bits_share_a_key():
    rng = np.random.default_rng(2)
    a = rng.integers(0, 1 << 63, 3000, dtype=np.uint64) * np.uint64(2) + rng.integers(0, 2, 3000, dtype=np.uint64)
    b = a.copy()
    for i in range(len(b)):
        for k in rng.choice(64, i % 5, replace=False):
            b[i] ^= np.uint64(1) << np.uint64(k)
    ka, ra = simhash.key_rows(a)
    kb, rb = simhash.key_rows(b)
    sa, sb = [set() for _ in a], [set() for _ in b]
    for k, r in zip(ka, ra):
        sa[r].add(k)
    for k, r in zip(kb, rb):
        sb[r].add(k)
    assert all(x & y for x, y in zip(sa, sb))


def brute_components(fp):
    parent = list(range(len(fp)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(fp)):
        for j in np.flatnonzero(np.bitwise_count(fp[i + 1 :] ^ fp[i]) <= 4) + i + 1:
            a, b = find(i), find(int(j))
            parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fp))]


@pytest.mark.parametrize("most", [4096, 40])
def test_links_of_dense_groups(spark, most):
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 62, 20, dtype=np.uint64)
    fp = np.unique(np.concatenate([base, *[base[k % 3] ^ (np.uint64(1) << np.uint64(rng.integers(64))) ^ (np.uint64(1) << np.uint64(rng.integers(64))) for k in range(300)]], axis=None))
    df = spark.createDataFrame([(int(x),) for x in fp.view(np.int64)], "fp long")
    roots = {r[0]: r[1] for r in common.components(simhash.links(df, most)).collect()}
    want = brute_components(fp)
    label = [roots.get(int(x), int(x)) for x in fp.view(np.int64)]
    assert len(set(zip(want, label))) == len(set(want)) == len(set(label))


def test_near_duplicates(spark, docs, texts):
    out = {r["doc_id"]: r for r in simhash.near_duplicates(docs).collect()}
    ids = sorted(texts)
    fp = np.array([slow_fingerprint(texts[i]) for i in ids], np.uint64)
    assert [out[i]["component_id"] for i in ids] == [ids[k] for k in brute_components(fp)]
    assert all(out[i]["fingerprint"] == format(int(f), "016x") for i, f in zip(ids, fp))
    some = simhash.near_duplicates(odd(spark)).collect()
    assert len(some) == 2 * len(ODD) and {r["component_id"] for r in some if r["fingerprint"] == "0" * 16} == {1}
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


def shingles(text):
    w = text.encode().lower().split()
    return {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def components_by_sets(sets):
    label = list(range(len(sets)))
    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if label[i] != label[j] and (a == sets[j] or both / (len(a) + len(sets[j]) - both) >= 0.8):
                label = [min(label[i], label[j]) if x in (label[i], label[j]) else x for x in label]
    return label


@pytest.mark.parametrize("bounds", [{}, {"most_rows": 3}])
def test_stage_drops_planted_near_copies(spark, bounds):
    rng = random.Random(6)
    words = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(900)]
    texts = []
    for _ in range(40):
        t = [rng.choice(words) for _ in range(rng.randrange(60, 400))]
        texts.append(" ".join(t))
        for changes in (1, len(t) // 80, len(t) // 45, len(t) // 20):  # similarities around 0.97 to 0.6
            u = t[:]
            for k in rng.sample(range(len(u)), changes):
                u[k] = rng.choice(words).upper()
            texts.append(" ".join(u))
    texts += ["", " ", None, "one two", "One  two", "one two three"]
    df = common.cut(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3))
    want = components_by_sets([shingles(t or "") for t in texts])
    got = {r["doc_id"]: r for r in near_copies.near_copies(df, **bounds).collect()}
    assert [got[i]["component_id"] for i in range(len(texts))] == want
    assert sum(r["kept"] for r in got.values()) == len(set(want)) < 0.6 * len(texts)
    if not bounds:
        import corpus_pipeline as P

        out = dict(P.STAGES)["near_dedup"](spark, df, SF)
        assert sorted(r["doc_id"] for r in out.collect()) == sorted(set(want))
        assert near_copies.near_copies(df.limit(0)).count() == 0
        assert near_copies.drop_near_copies(odd(spark)).columns == odd(spark).columns


def test_components(spark):
    rng = random.Random(4)
    edges = [(i, i + 1) for i in range(60)] + [(100, k) for k in range(101, 400)] + [(rng.randrange(500, 600), rng.randrange(500, 600)) for _ in range(80)]
    got = {r[0]: r[1] for r in common.components(spark.createDataFrame(edges, "a long, b long").repartition(5)).collect()}
    assert all(got[i] == 0 for i in range(1, 61)) and got[0] == 0 and all(got[k] == 100 for k in range(101, 400))
    x, y = common.forest(np.array([a for a, _ in edges]), np.array([b for _, b in edges]))
    assert all(got[int(i)] == int(j) for i, j in zip(x, y))


# -- languages and toxicity
def test_language_network_on_held_out_texts(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    net = language_id.fit(docs, per_language=150)
    out = language_id.identify(docs, net).where(language_id.held_out())
    right = out.agg(F.avg((F.col("lang_pred") == F.col("lang")).cast("int"))).first()[0]
    assert right > 0.97
    o = language_id.identify(odd(spark), net).collect()
    assert all((r["lang_pred"] == "und") == (not any(ch.isalpha() for ch in r["text"] or "")) for r in o) and all(0 <= r["score"] <= 1 for r in o)
    assert language_id.identify(docs.limit(0), net).count() == 0
    none = language_id.fit(docs.withColumn("lang", F.lit(None).cast("string")))
    assert none is None and language_id.identify(docs.limit(3), none).first()["lang_pred"] == "und"
    assert language_id.keep_identified(odd(spark)).columns == odd(spark).columns


def test_the_network_decides_what_the_language_stage_keeps(spark, docs):
    some = docs.where("text rlike '[a-z]'")
    kept = language_id.keep_identified(some, least_score=0.999).count()
    net = language_id.fit(some)
    assert kept == language_id.identify(some, net).where("score >= 0.999").count() < some.count()
    unlabelled = odd(spark).withColumn("lang", F.lit(None).cast("string"))
    left = language_id.keep_identified(unlabelled)
    assert left.columns == unlabelled.columns and left.count() == 2 * sum(any(ch.isalpha() for ch in t or "") for t in ODD)


def test_tables_give_what_the_filters_give():
    net = language_id.train([[b"the cat sat on it", b"it sat"], [b"der hund ist da und"], ["le chat où est là".encode()]], ["en", "de", "fr"], seen=30)
    w = language_id.windows_of("a text with a few signs: àéîõü ЖЯ 日本".encode())
    emb = net.embedding[w]
    pooled = [np.concatenate([emb[:, j : j + w.shape[1] - k + 1] for j in range(k)], axis=2) @ f for k, f in zip(language_id.WIDTHS, net.filters)]
    h = np.maximum(np.concatenate([x.max(axis=1) for x in pooled], axis=1) + net.bias, 0)
    z = h @ net.out + net.out_bias
    z = z - z.max() - np.log(np.exp(z - z.max()).sum())
    assert np.allclose(net.window_log_probs(w, net.tables()), z, atol=1e-3)


def test_chain_finds_terms_and_leaves_clean_texts():
    rng = random.Random(5)
    words = ["".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(300)]
    rows, shapes, y = [], [], []
    for i in range(600):
        t = [rng.choice(words) for _ in range(60)]
        bad = i % 4 == 0
        if bad:
            t[7] = rng.choice(["vilest", "wretchen", "vilesome"])
        rows.append(toxicity.features(" ".join(t)))
        shapes.append(toxicity.shape(" ".join(t)))
        y.append([float(i % 3 > 0), float(bad)])
    shapes = np.array(shapes)
    chain = toxicity.train_chain(rows[:400], shapes[:400], np.array(y[:400]), ["quality", "toxic"])
    place = {int(b): i for i, b in enumerate(chain.picked)}
    p = chain.probabilities([np.array([place[f] for f in r.tolist() if f in place], int) for r in rows[400:]], shapes[400:])[:, 1]
    assert ((p >= 0.5) == np.array([b[1] > 0 for b in y[400:]])).all()
    assert len(chain.weights[1]) == len(chain.picked) + toxicity.SHAPE + 2  # the earlier category feeds the later one


def test_threshold_comes_from_out_of_fold_probabilities():
    p, y = np.array([0.9, 0.4, 0.3, 0.2, *[0.1] * 96]), np.array([1, 1, 0, 1, *[0] * 96])
    assert toxicity.choose_threshold(p, y, 0.0) == pytest.approx(0.35)
    assert toxicity.choose_threshold(p, y, 0.02) == pytest.approx(0.15)
    assert toxicity.choose_threshold(p, p > 2) == toxicity.choose_threshold(p, p < 2) == 0.5


def test_links_of_the_chain_on_held_out_labels(spark):
    """Labels of sf0.1, copies removed, in two halves by id: learned from one; in the other, toxic texts are found in
    every language, clean ones left alone, and the first link beats the answer that most texts have."""
    d, n = spark.read.parquet("/root/testdata/sf0.1/documents.parquet"), spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    rows = d.dropDuplicates(["text"]).join(n, "doc_id").where("quality is not null and toxic is not null").select("doc_id", "text", "lang", "quality", "toxic").collect()
    half = np.array([r["doc_id"] * 2654435761 % 4294967296 < 1 << 31 for r in rows])
    found, shapes = [toxicity.features(r["text"] or "") for r in rows], np.array([toxicity.shape(r["text"] or "") for r in rows])
    y = np.array([(r["quality"], r["toxic"]) for r in rows], float)
    chain = toxicity.train_chain([f for f, h in zip(found, half) if h], shapes[half], y[half], ["quality", "toxic"])
    place = {int(b): i for i, b in enumerate(chain.picked)}
    p = chain.probabilities([np.array([place[x] for x in f.tolist() if x in place], int) for f, h in zip(found, half) if not h], shapes[~half])
    lang, y = np.array([r["lang"] for r, h in zip(rows, half) if not h]), y[~half]
    hit, bad = p[:, 1] >= chain.threshold, y[:, 1] > 0
    for x in ("en", "de", "fr", "es"):
        assert hit[bad & (lang == x)].mean() > 0.75 and hit[~bad & (lang == x)].mean() < 0.04
    assert hit[bad].mean() > 0.85
    assert ((p[:, 0] >= 0.5) == (y[:, 0] > 0)).mean() > y[:, 0].mean() + 0.05


def test_toxicity_rows(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    chain = toxicity.fit(docs, labels)
    out = toxicity.rate(odd(spark), chain)
    assert out.count() == 2 * len(ODD) and out.where("p_toxic is null or p_toxic < 0 or p_toxic > 1").count() == 0
    assert toxicity.fit(docs, labels.limit(0)) is None
    assert toxicity.rate(docs, None).where("is_toxic").count() == 0
    assert toxicity.drop_toxic(odd(spark), labels).columns == odd(spark).columns


# -- URLs
def slow_verdict(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = min([rest.find(x) for x in "/?#" if x in rest] or [len(rest)])
        host = "".join(chr(ord(x) + 32) if "A" <= x <= "Z" else x for x in rest[:cut])
        path = rest[cut:]
        path = path[: min([path.find(x) for x in "?#" if x in path] or [len(path)])]
    fits = [(len(r), r, v) for r, v in url_filter.RULES for h, p in [(r.partition("/")[0], "/" + r.partition("/")[2])] if (host == h or host.endswith("." + h)) and path.startswith(p)]
    if fits:
        return host, path, max(fits)[1], max(fits)[2]
    w = url_filter.model()
    return host, path, None, "block" if sum(w[g] for g in url_filter.grams(host, path)) + w[-1] >= 0 else "allow"


def test_url_verdicts(spark):
    urls = [None, "", "no scheme", "http://", "http://A.NET", "http://a.net/", "http://x.Example.net/en/1?q#f", "http://example.com/de/", "http://notexample.com/de/", "http://example.com/de", "https://b.org/fr/x", "http://spam-farm.example.org/en/7", "http://ä.ÖX.org/É", "a://b://c.net/x", "http://h?x/y", "http://net/z", "http://cheap-pills.example.com/en/4\nfoo", "ftp://user@host:80/p/q"]
    urls += [r[0] for r in spark.read.parquet(f"{SF}/pages.parquet").select("url").collect()]
    df = spark.createDataFrame([(u, 1, "x") for u in urls], "url string, host int, verdict string")
    out = url_filter.judge(df).select("host", "path", "rule", "verdict").collect()
    assert [tuple(r) for r in out] == [slow_verdict(u) for u in urls]
    assert url_filter.judge(df.limit(0)).count() == 0


def test_url_model_on_held_out_rows_and_a_table(spark):
    rows = url_filter.labelled_urls()
    random.Random(1).shuffle(rows)
    k = len(rows) * 4 // 5
    table = spark.createDataFrame([*rows[:k], (None, 0), ("http://x/", None)], "url string, label int").repartition(3)
    w = url_filter.fit(table)
    assert w == url_filter.fit(table.repartition(5))
    right = [a == bool(y) for a, (_, y) in zip(url_filter.predicted([u for u, _ in rows[k:]], w), rows[k:])]
    assert np.mean(right) > 0.93
    out = url_filter.judge(table.drop("label"), weights=w).where("rule is null").select("url", "verdict").collect()
    assert [r["verdict"] == "block" for r in out] == url_filter.predicted([r["url"] for r in out], w)
    assert url_filter.fit(table.limit(0)) == (0,) * (url_filter.BUCKETS + 1)


def test_of_equal_rules_the_first_given_wins(spark):
    df = spark.createDataFrame([("http://a.b/c",)], "url string")
    for first in ("block", "allow"):
        other = "allow" if first == "block" else "block"
        assert url_filter.judge(df, rules=(("a.b/c", first), ("a.b/c", other))).first()["verdict"] == first


# -- tokens
def test_word_ids_equal_the_library(texts):
    w = WordIds(tokenizer_file("word_bpe_49k.json"))
    for t in [*list(texts.values())[:60], *[x or "" for x in ODD]]:
        assert w.encode(t) == np.array(w.tokenizer.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t


def test_token_counts_equal_the_library(spark, texts):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(tokenizer_file("byte_bpe_50k.json"))
    some = [*list(texts.values())[:60], *[x or "" for x in ODD]]
    rng = random.Random(6)
    some += ["".join(rng.choice("a b'stlrevdm\n\t!1é ") for _ in range(rng.randrange(60))) for _ in range(400)]
    want = [len(lib.encode(t, add_special_tokens=False).ids) for t in some]
    assert token_counts.counter(tokenizer_file("byte_bpe_50k.json")).count(some).tolist() == want
    out = token_counts.count_tokens(odd(spark), tokenizer_file("byte_bpe_50k.json"))
    assert out.count() == 2 * len(ODD) and out.where("text is null").first()["n_tokens"] == 0


def test_transitions_emit_what_merging_gives():
    """Every prefix of random byte strings: the changes along the path add up to the number of merged tokens."""
    machine = automaton.Transducer(tokenizer_file("byte_bpe_50k.json"), most_states=500)
    rng = random.Random(8)
    words = [bytes(rng.choice(b" theaionrsl,\xc3\xa9\xe6\x97\xa50=-") for _ in range(rng.randrange(1, 40))) for _ in range(400)] + [b"a" * 90, b"ha" * 40, b" " * 50]
    stream, stops = np.frombuffer(b"".join(words), np.uint8), np.cumsum([len(w) for w in words])
    starts = np.concatenate([[0], stops[:-1]])
    for length in (1, 3, 1000):  # the second and third run start after the states were forgotten
        ends = np.minimum(starts + length, stops)
        assert machine.follow(stream, starts, ends).tolist() == [len(machine.merges.merge(w[:length])) for w in words]


def test_prefix_scan_composes():
    rng = np.random.default_rng(7)
    maps = rng.integers(0, 11, (37, 11))
    at, want = np.arange(11), []
    for m in maps:
        at = m[at]
        want.append(at)
    assert (token_counts.prefix_scan(maps) == np.array(want)).all()
    k = rng.integers(1, 11, 5000).astype(np.uint8)
    assert (token_counts.word_starts(k, 64) == token_counts.word_starts(k, 5000)).all()


def unigram_proto():
    """The vocabulary file with its model type set to unigram, for the library as the reference of the best path."""
    proto = open(tokenizer_file("piece_bpe_32k.model"), "rb").read()
    return proto + bytes([0x12, 0x02, 0x18, 0x01])  # a later field of the same number is merged over the earlier


def test_pieces_equal_the_library(texts):
    import sentencepiece

    m = pieces_codec.PieceCodec(tokenizer_file("piece_bpe_32k.model"))
    lib = sentencepiece.SentencePieceProcessor(model_file=tokenizer_file("piece_bpe_32k.model"))
    for t in [*list(texts.values())[:40], *[x or "" for x in ODD], "ab" * 300 + " " + "xyz" * 200, "=-" * 150 + "ha" * 300]:
        ids = m.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == lib.encode(t), t
        if "▁" not in t:
            assert m.decode(ids) == t


def test_viterbi_equals_the_library_and_brute_force(texts):
    import sentencepiece

    proto = unigram_proto()
    assert pieces_codec.model_type(proto) in (1, 2)
    m = pieces_codec.PieceCodec(proto=proto)
    m.kind = pieces_codec.UNIGRAM
    lib = sentencepiece.SentencePieceProcessor(model_proto=proto)
    words = sorted({w for t in list(texts.values())[:30] for w in t.split()})[:400]
    score = lambda ids: sum(lib.get_score(i) for i in ids)
    for w in words:
        mine, theirs = np.frombuffer(m.encode(w), "<u4").tolist(), lib.encode(w)
        if len(mine) == len(theirs) or pieces_codec.model_type(proto) == 1:
            assert score(mine) >= score(theirs) - 1e-3 * abs(score(theirs))
    # all cuts of short words
    for w in [x for x in words if len(x) < 8 and x.isascii()][:60]:
        t, best = "▁" + w, -1e18
        for mask in range(1 << (len(t) - 1)):
            parts, at = [], 0
            for i in range(1, len(t) + 1):
                if i == len(t) or mask >> (i - 1) & 1:
                    parts.append(t[at:i])
                    at = i
            best = max(best, sum(m.score_of.get(p, m.floor if len(p) == 1 else -1e18) for p in parts))
        back, at, total = m.viterbi(np.array([[ord(x) for x in t]], np.uint32))[0][0], len(t), 0.0
        while at:
            total += m.score_of.get(t[at - back[at] : at], m.floor)
            at -= back[at]
        assert abs(total - best) < 1e-6


def test_pieces_stay_apart_as_merging_says():
    m = pieces_codec.PieceCodec(tokenizer_file("piece_bpe_32k.model"))
    rng = random.Random(11)
    pieces = [m.text_of[i] for i in rng.sample(sorted(m.text_of), 300)] + ["a", "aa", "▁", "▁▁", "▁▁▁▁", "---", "--", "=", "==", "日", "☃"]
    for _ in range(6000):
        a, b = rng.choice(pieces), rng.choice(pieces)
        if m.merge(a) == [a] and m.merge(b) == [b]:
            assert m.stay_apart(a, b) == (m.merge(a + b) == [a, b]), (a, b)


def test_forgetting_changes_no_ids(texts):
    path = tokenizer_file("piece_bpe_32k.model")
    few, many = pieces_codec.PieceCodec(path, most=50), pieces_codec.PieceCodec(path)
    some = list(texts.values())[:30]
    assert [few.encode(t) for t in some] == many.encode_batch(some)


def test_codec_frames(spark):
    path = tokenizer_file("piece_bpe_32k.model")
    out = pieces_codec.encode(odd(spark), path)
    assert out.count() == 2 * len(ODD) and pieces_codec.encode(odd(spark).limit(0), path).count() == 0
    assert out.where("not decoded_same").count() == 2 * sum("▁" in (t or "") for t in ODD)  # the mark itself reads as a space
    back = [r["text"] for r in pieces_codec.decode(out, path).collect()]
    assert sorted(back) == sorted([(t or "").replace("▁", " ") for t in ODD] * 2)


# -- packing
def test_packing(spark, docs, texts):
    path = tokenizer_file("word_bpe_49k.json")
    for df in (docs, odd(spark)):
        rows = packing.pack_documents(df, path, with_ids=True).collect()
        by = {}
        for r in rows:
            assert len(r["ids"]) == 4 * r["length"] and zlib.crc32(r["ids"]) == r["ids_crc32"]
            by.setdefault(r["sequence_id"], []).append(r)
        for seq in by.values():
            at = 0
            for r in sorted(seq, key=lambda r: r["offset"]):
                assert r["offset"] == at
                at += r["length"]
            assert at <= 4096 and seq[0]["padded_to"] == (at if at & (at - 1) == 0 else 4096)
        assert sorted(by) == list(range(len(by)))
    assert sum(r["length"] for r in rows) == sum(t for _, t in {(i, r["doc_tokens"]) for i, r in enumerate(rows) if r["start"] == 0})
    full = packing.materialise(packing.pack_documents(docs, path, with_ids=True)).collect()
    assert all(len(r["ids"]) <= 4096 for r in full)
    assert packing.pack_documents(docs.limit(0), path).count() == 0


def test_knapsack_and_cutting_stock():
    worth, counts = packing.best_pattern(np.array([3, 5, 7]), np.array([0.3, 0.55, 0.8]), 16)
    best = max(0.3 * a + 0.55 * b + 0.8 * c for a in range(6) for b in range(4) for c in range(3) if 3 * a + 5 * b + 7 * c <= 16)
    assert abs(worth - best) < 1e-9 and counts @ np.array([3, 5, 7]) <= 16
    rng = np.random.default_rng(8)
    h = {int(s): int(n) for s, n in zip(range(1, 129), rng.integers(0, 500, 128)) if n}
    plan, gap = packing.plan(h)
    assert 0 <= gap < 0.01
    used = dict.fromkeys(h, 0)
    for n, mix in plan:
        assert sum(s * q for s, q in mix.items()) <= 128
        for s, q in mix.items():
            used[s] += n * q
    assert used == h
    sizes = np.array(sorted(h))
    demand = np.array([h[int(s)] for s in sizes], float)
    bound = packing.cutting_stock(sizes, demand, 128)[1].sum()  # no packing needs fewer
    with pytest.raises(ArithmeticError):
        packing.cutting_stock(sizes, demand, 128, gap=0.0, most_rounds=3)
    assert bound - 1 <= sum(n for n, _ in plan) <= 1.005 * bound + 2


# -- vectors
def test_vectors(spark):
    rng = np.random.default_rng(9)
    base = rng.normal(size=(40, 16))
    x = np.concatenate([base, *[base[k % 4] + 0.05 * rng.normal(size=16) for k in range(160)], base[:1].repeat(60, 0)], axis=None).reshape(-1, 16)
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(900, None), (901, [0.0] * 16), (902, [float("nan")] * 16), (903, [1.0, None] + [0.0] * 14), (904, [1.0, 2.0]), (905, [2.0, 4.0]), (None, [5.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    out = {r["vec_id"]: r for r in vector_dedup.near_duplicate_vectors(df, shards=3).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    parent = list(range(len(x)))
    for i, j in zip(*np.nonzero(near)):
        a, b = i, j
        while parent[a] != a:
            a = parent[a]
        while parent[b] != b:
            b = parent[b]
        parent[max(a, b)] = min(a, b)

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    assert sum(out[i]["n_links"] for i in range(len(x))) >= 0.98 * near.sum()
    assert all(out[i]["n_links"] <= near[i].sum() for i in range(len(x)))
    assert all(out[i]["component_id"] == find(i) for i in range(len(x)))
    assert all(out[k]["n_links"] == 0 and out[k]["kept"] for k in (900, 901, 902, 903))
    assert out[904]["component_id"] == out[905]["component_id"] == 904
    assert vector_dedup.near_duplicate_vectors(df.limit(0)).count() == 0


def close_pairs(rng, n, d, every, noise):
    x = rng.normal(size=(n, d))
    x[1::every] = x[::every][: len(x[1::every])] + noise * rng.normal(size=x[1::every].shape)
    return (x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32)


@pytest.mark.parametrize(("n", "d", "every"), [(3000, 24, 3), (6000, 64, 200)])  # many links, and few among vectors without
def test_graph_recall_without_own_hits(n, d, every):
    x = close_pairs(np.random.default_rng(10), n, d, every, 0.02)
    g = vector_dedup.Graph(x)
    some = np.arange(0, n, 12)
    q = vector_dedup.probes(x[some].astype(float), 0.95).astype(np.float32)
    assert ((q * x[some]).sum(axis=1) >= 0.95).all()
    width = vector_dedup.audited_width(g, q, np.full(len(some), -1), 0.95, 0.98)
    a, b = g.within(x, 0.95, width)
    got = set(zip(a[a != b].tolist(), b[a != b].tolist()))
    near = x @ x.T >= 0.95
    np.fill_diagonal(near, False)
    want = set(zip(*[v.tolist() for v in np.nonzero(near)]))
    assert len(want) >= n // every and len(got & want) >= 0.98 * len(want)


def test_every_vector_is_in_reach():
    rng = np.random.default_rng(12)
    x = np.concatenate([close_pairs(rng, 4000, 8, 2, 0.001), close_pairs(rng, 4000, 8, 2, 0.3)])
    g = vector_dedup.Graph(x, links=4, beam=8)
    assert g.reached().all()


def test_an_audit_counts_no_vector_as_its_own_link():
    x = np.eye(40, 64, dtype=np.float32)
    g = vector_dedup.Graph(x)
    place = np.empty(40, np.int64)
    place[g.label] = np.arange(40)
    assert vector_dedup.audit(g, x, place, 0.95, 16) == (1.0, 1.0, 0)
    assert vector_dedup.audit(g, x, np.full(40, -1), 0.95, 16)[2] == 40


# -- columns of the user's
CLASHES = {"lang_pred": 7, "score": 8, "is_toxic": 9, "p_toxic": 10, "__p": 11, "__rid": 12, "__url": 13, "__key": 14, "a.b": 15, "__bucket": 16, "__c0": 17, "__id": 18, "__salt": 19, "t": 20, "__zone": 21, "SHARD_": 22}


def clashing(spark, texts):
    kinds = ", ".join(f"`{n}` int" for n in CLASHES)
    rows = [(i, t, "en", *CLASHES.values()) for i, t in enumerate(texts)]
    return common.cut(spark.createDataFrame(rows, f"doc_id long, text string, lang string, {kinds}"))


def one_language(df):
    return language_id.keep_identified(df)


@pytest.mark.parametrize("stage", ["language", "toxic", "exact", "near_sim", "near_jaccard", "shards", "url", "counts"])
def test_clashing_columns_keep_their_values(spark, docs, stage):
    texts = ["the cat sat on the mat and saw it", "the cat sat on the mat and saw it", "", None, "der hund ist da und bellt"]
    df = clashing(spark, texts)
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    run = {
        "language": language_id.keep_identified,
        "toxic": lambda x: toxicity.drop_toxic(x, labels),
        "exact": exact_dedup.drop_exact_duplicates,
        "near_sim": simhash.drop_near_duplicates,
        "near_jaccard": near_copies.drop_near_copies,
        "shards": lambda x: sharding.shuffle_into_shards(x, 2),
        "url": lambda x: url_filter.judge(x, "text"),
        "counts": lambda x: token_counts.count_tokens(x, tokenizer_file("byte_bpe_50k.json")),
    }[stage]
    for frame in (df, df.limit(0)):
        out = run(frame)
        assert out.columns[: len(df.columns)] == df.columns
        got = out.collect()
        assert bool(got) == (frame is df)
        for r in got:
            assert [r[n] for n in CLASHES] == list(CLASHES.values())


# -- pipeline
def test_pipeline_stages(spark, docs):
    import corpus_pipeline as P

    assert [n for n, _ in P.STAGES] == ["language_id", "toxicity", "exact_dedup", "near_dedup", "packing"]
    at = docs
    counts = []
    for name, f in P.STAGES:
        out = common.cut(f(spark, at, SF))
        if name != "packing":
            assert out.columns == docs.columns
        counts.append(out.count())
        at = out
    assert counts[0] >= counts[1] >= counts[2] >= counts[3] > 0
    assert P.run(spark, SF).count() == counts[-1]


def test_registered():
    assert {f"op{n}" for n in range(1, 11)} <= {n.split("_")[0] for n in queries()}


def test_near_copies_leave_no_shuffle_files(spark, docs):
    """Each step is checkpointed; files of its shuffles would pile up until the driver collects its garbage."""
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()

    def shuffles() -> set[str]:
        files = disk.getAllFiles()
        return {x for x in (files.apply(i).getName() for i in range(files.size())) if x.startswith("shuffle_")}

    before = shuffles()
    found = near_copies.near_copies(docs, fingerprints=True)
    for _ in range(50):
        left = shuffles() - before
        if not left:
            break
        time.sleep(0.1)
    assert not left
    assert found.count() == docs.count()
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"
