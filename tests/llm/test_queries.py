"""The registered queries and the pipeline against plain versions of them, on the smallest tables."""

import re
import unicodedata
import zlib

import numpy as np
import pytest
from test_operators import CLASHES, ODD, SF, brute_components, components_by_sets, shingles, slow_fingerprint

import corpus_pipeline as P
from skyfront.llm import common, language_id, packing, toxicity
from skyfront.llm.queries import queries, tokenizer_file


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] or "" for r in docs.select("doc_id", "text").collect()}


def rows(spark, name):
    return queries()[name](spark, SF).collect()


def test_op1(spark, texts):
    out = {r["doc_id"]: r for r in rows(spark, "op1_sharding")}
    assert set(out) == set(texts)
    for i, r in out.items():
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(texts[i].encode()) + 1, zlib.crc32(texts[i].encode()), "rows", None)
    slots = [sorted(r["slot"] for r in out.values() if r["shard"] == k) for k in range(16)]
    assert all(s == list(range(len(s))) for s in slots) and max(map(len, slots)) - min(map(len, slots)) <= 1


def test_op3(spark, texts):
    ids = sorted(texts)
    fp = np.array([slow_fingerprint(texts[i]) for i in ids], np.uint64)
    want = {i: (f"{int(f):016x}", ids[k]) for i, f, k in zip(ids, fp, brute_components(fp))}
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in rows(spark, "op3_simhash")} == want


def test_op6(spark, texts):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(tokenizer_file("word_bpe_49k.json"))
    ids = {i: np.array([*lib.encode(t, add_special_tokens=False).ids, 2], "<u4") for i, t in texts.items()}
    out, seen = rows(spark, "op6_packing"), {i: 0 for i in texts}
    for r in sorted(out, key=lambda r: r["start"]):
        part = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert r["start"] == seen[r["doc_id"]] and r["ids_crc32"] == zlib.crc32(part.tobytes()) and r["doc_tokens"] == len(ids[r["doc_id"]])
        seen[r["doc_id"]] += r["length"]
    assert seen == {i: len(x) for i, x in ids.items()}
    total = {}
    for r in sorted(out, key=lambda r: r["offset"]):
        assert r["offset"] == total.get(r["sequence_id"], 0)
        total[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(total.values()) <= 4096 and len(total) <= sum(seen.values()) / 4096 * 1.02 + 1


def test_op7(spark, texts):
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=tokenizer_file("piece_bpe_32k.model"))
    for r in rows(spark, "op7_sentencepiece"):
        assert np.frombuffer(r["ids"], "<u4").tolist() == lib.encode(texts[r["doc_id"]]) and r["decoded_same"]


def test_op8(spark, texts):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(tokenizer_file("byte_bpe_50k.json"))
    want = {i: (len(t.encode()), n := len(lib.encode(t, add_special_tokens=False).ids), n > 1024) for i, t in texts.items()}
    assert {r["doc_id"]: (r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in rows(spark, "op8_token_counts")} == want


def slow_language(net, text):
    """The network as its formulas say, one window after the other; None without letters."""
    if not any(unicodedata.category(x)[0] == "L" for x in text or ""):
        return None
    raw, total = text.encode(), 0.0
    for s in range(0, len(raw), language_id.WINDOW):
        window = np.zeros(language_id.WINDOW, int)
        part = raw[s : s + language_id.WINDOW]
        window[: len(part)] = list(part)
        emb = net.embedding[window]
        pooled = [np.concatenate([emb[j : j + len(emb) - w + 1] for j in range(w)], axis=1) @ f for w, f in zip(language_id.WIDTHS, net.filters)]
        z = np.maximum(np.concatenate([x.max(axis=0) for x in pooled]) + net.bias, 0) @ net.out + net.out_bias
        total = total + len(part) * (z - z.max() - np.log(np.exp(z - z.max()).sum()))
    p = np.exp(total / len(raw) - (total / len(raw)).max())
    return net.languages[int(p.argmax())], float(p.max() / p.sum())


def slow_toxicity(chain, text):
    place = {int(b): i for i, b in enumerate(chain.picked)}
    on, dense, before = [place[f] for f in toxicity.features(text or "").tolist() if f in place], list(toxicity.shape(text or "")), []
    for w in chain.weights:
        z = sum(w[i] for i in on) + float(np.dot(w[len(place) :], [*dense, *before, 1.0]))
        before.append(1 / (1 + np.exp(-z)))
    return before


def test_op4_and_op10(spark, docs, texts):
    net, chain = language_id.fit(docs), toxicity.fit(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    for r in rows(spark, "op4_language_id"):
        want = slow_language(net, texts[r["doc_id"]])
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
        assert (r["lang_pred"], r["score"]) == (want[0], pytest.approx(want[1], abs=1e-3)) if want else r["lang_pred"] == "und"
    for r in rows(spark, "op10_toxicity"):
        want = slow_toxicity(chain, texts[r["doc_id"]])
        assert (r["p_quality"], r["p_toxic"]) == pytest.approx(tuple(want), abs=1e-6) and r["is_toxic"] == (r["p_toxic"] >= chain.threshold)


@pytest.fixture(scope="module")
def messy(spark, docs):
    """Documents, odd texts, repeated rows, null ids, and columns whose names clash with helpers."""
    base = [(r["doc_id"], r["text"], r["lang"], r["source"], r["n_chars"]) for r in docs.collect()]
    rows_ = [*base, *base[:20], *[(5000 + i if i % 7 else None, t, None, None, None) for i, t in enumerate(ODD)]]
    kinds = ", ".join(f"`{n}` int" for n in CLASHES if n not in ("source",))
    df = spark.createDataFrame([(*r, *CLASHES.values()) for r in rows_], f"doc_id long, text string, lang string, source string, n_chars long, {kinds}")
    return common.cut(df.repartition(3))


def test_stages_equal_plain_versions(spark, messy):
    stages, labels = dict(P.STAGES), spark.read.parquet(f"{SF}/labels.parquet")
    assert list(stages) == ["language_id", "toxicity", "exact_dedup", "near_dedup", "packing"]
    key = lambda r: (r["doc_id"], r["text"])
    order = lambda x: sorted(map(str, x))

    def check(name, df, want):
        out = common.cut(stages[name](spark, df, SF))
        assert out.columns == df.columns
        got = out.collect()
        assert order(map(key, got)) == order(want)
        assert all(r[n] == v for r in got for n, v in CLASHES.items())
        assert stages[name](spark, df.limit(0), SF).count() == 0
        return out, got

    net, at = language_id.fit(messy), messy.collect()
    guess = [slow_language(net, r["text"]) for r in at]
    assert min(abs(g[1] - language_id.LEAST_SCORE) for g in guess if g) > 1e-4
    df, at = check("language_id", messy, [key(r) for r, g in zip(at, guess) if g and g[1] >= language_id.LEAST_SCORE])
    chain = toxicity.fit(df, labels)
    df, at = check("toxicity", df, [key(r) for r in at if slow_toxicity(chain, r["text"])[-1] < chain.threshold])
    first = {}
    for r in at:
        norm = re.sub(r"[\x20\x09-\x0D]+", " ", r["text"])
        mine = (r["doc_id"] is None, r["doc_id"] or 0, r["text"])
        first[norm] = min(first.get(norm, mine), mine)
    df, at = check("exact_dedup", df, [(None if none else i, t) for none, i, t in first.values()])
    at.sort(key=lambda r: (r["doc_id"] is None, r["doc_id"] or 0))
    label = components_by_sets([shingles(r["text"]) for r in at])
    df, at = check("near_dedup", df, [key(at[k]) for k in sorted(set(label))])
    packed = stages["packing"](spark, df, SF).collect()
    plain = packing.pieces(df, tokenizer_file("word_bpe_49k.json")).collect()
    assert order((r["doc_id"], r["start"], r["ids_crc32"]) for r in packed) == order((r["doc_id"], r["start"], r["ids_crc32"]) for r in plain)
    assert stages["packing"](spark, df.limit(0), SF).count() == 0


def test_run_is_all_stages(spark, docs):
    at = docs
    for _, stage in P.STAGES:
        at = common.cut(stage(spark, at, SF))
    assert sorted(map(str, P.run(spark, SF).select("doc_id", "start", "ids_crc32").collect())) == sorted(map(str, at.select("doc_id", "start", "ids_crc32").collect()))
