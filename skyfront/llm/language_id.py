"""Language identification by a byte convolutional network trained in numpy.

A window of bytes goes through filters of several widths over byte embeddings, the maximum of each
filter over the window, and a softmax layer. At prediction the embedding and filters are folded into
tables of byte pairs, so a filter costs one or two look-ups a position. A text is cut into windows of a fixed
length that cover all of it; its log probabilities are the windows' mean, weighted by their lengths.
Training sees windows of the same length from random places of whole texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import c, free_name, without
from .common import give_back, ship_texts, text_of

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 8
BYTES = 256  # 0 is padding too
#: Default for the stage: a text stays when one language is likelier than all others together.
LEAST_SCORE = 0.5


@dataclass
class ByteNetwork:
    languages: list[str]
    embedding: np.ndarray  # BYTES x E
    filters: list[np.ndarray]  # (w * E) x FILTERS
    bias: np.ndarray  # one for each filter
    out: np.ndarray  # filters x languages
    out_bias: np.ndarray

    def tables(self) -> list[list[np.ndarray]]:
        """Per width the output of its bytes by twos: [first * 256 + second], and of a last odd one by itself."""
        e = self.embedding.shape[1]
        folded = []
        for w, f in zip(WIDTHS, self.filters):
            one = [self.embedding @ f[j * e : (j + 1) * e] for j in range(w)]
            pair = lambda x, y: np.ascontiguousarray((x[:, None, :] + y[None, :, :]).reshape(-1, FILTERS), np.float32)
            folded.append([pair(*one[j : j + 2]) if j + 1 < w else one[j].astype(np.float32) for j in range(0, w, 2)])
        return folded

    def window_log_probs(self, windows: np.ndarray, tables: list[list[np.ndarray]]) -> np.ndarray:
        """Log probabilities by language for each row of bytes."""
        one = windows.astype(np.int32)
        two = one[:, :-1] * BYTES + one[:, 1:]
        n, pooled = windows.shape[1], []
        for w, parts in zip(WIDTHS, tables):
            conv = None
            for j, t in enumerate(parts):
                at = 2 * j
                got = t.take((two if at + 1 < w else one)[:, at : at + n - w + 1], axis=0)
                conv = got if conv is None else np.add(conv, got, out=conv)
            pooled.append(conv.max(axis=1))
        h = np.maximum(np.concatenate(pooled, axis=1) + self.bias, 0)
        z = h @ self.out + self.out_bias
        z -= z.max(axis=1, keepdims=True)
        return z - np.log(np.exp(z).sum(axis=1, keepdims=True))


def windows_of(text: bytes, length: int = WINDOW) -> np.ndarray:
    """The whole text in rows of ``length`` bytes, the last one padded."""
    n = max(1, -(-len(text) // length))
    flat = np.zeros(n * length, np.uint8)
    flat[: len(text)] = np.frombuffer(text, np.uint8)
    return flat.reshape(n, length)


def train(texts: list[list[bytes]], labels: list[str], seen: int = 50_000, batch: int = 64, size: int = 8, rate: float = 0.004, seed: int = 4) -> ByteNetwork:
    """Adam on cross-entropy. A text is a list of windows of at most WINDOW bytes; each epoch takes the next window of every text, until ``seen`` have been."""
    rng = np.random.default_rng(seed)
    languages = sorted(set(labels))
    y = np.array([languages.index(x) for x in labels], np.int64)
    epochs = -(-seen // max(1, len(y)))
    k = FILTERS * len(WIDTHS)
    p = {"e": rng.normal(0, 0.3, (BYTES, size)), "out": rng.normal(0, 0.2, (k, len(languages))), "b": np.zeros(k), "ob": np.zeros(len(languages))}
    for w in WIDTHS:
        p[f"f{w}"] = rng.normal(0, 0.5 / np.sqrt(w), (w * size, FILTERS))
    m = {n: [np.zeros_like(v), np.zeros_like(v)] for n, v in p.items()}
    t = 0
    for epoch in range(epochs if len(languages) > 1 else 0):
        order = rng.permutation(len(y))
        for s in range(0, len(y), batch):
            idx = order[s : s + batch]
            x = np.zeros((len(idx), WINDOW), np.int64)
            for r, i in enumerate(idx):
                piece = texts[i][epoch % len(texts[i])][:WINDOW]
                x[r, : len(piece)] = np.frombuffer(piece, np.uint8)
            emb = p["e"][x]
            pooled, where, cols = [], [], []
            for w in WIDTHS:
                n = x.shape[1] - w + 1
                view = np.concatenate([emb[:, j : j + n] for j in range(w)], axis=2)
                conv = view @ p[f"f{w}"]
                top = conv.argmax(axis=1)
                pooled.append(np.take_along_axis(conv, top[:, None, :], axis=1)[:, 0])
                where.append(top)
                cols.append(view)
            pre = np.concatenate(pooled, axis=1) + p["b"]
            h = np.maximum(pre, 0)
            z = h @ p["out"] + p["ob"]
            z = np.exp(z - z.max(axis=1, keepdims=True))
            z /= z.sum(axis=1, keepdims=True)
            z[np.arange(len(idx)), y[idx]] -= 1
            z /= len(idx)
            dh = (z @ p["out"].T) * (pre > 0)
            g = {"out": h.T @ z, "ob": z.sum(0), "b": dh.sum(0), "e": np.zeros_like(p["e"])}
            rows = np.arange(len(idx))[:, None]
            for q, w in enumerate(WIDTHS):
                d = dh[:, q * FILTERS : (q + 1) * FILTERS]
                at = where[q]
                v = cols[q][rows, at]  # batch x filters x (w * size)
                g[f"f{w}"] = np.einsum("bfk,bf->kf", v, d)
                back = np.einsum("bf,kf->bfk", d, p[f"f{w}"])
                for j in range(w):
                    np.add.at(g["e"], x[rows, at + j], back[:, :, j * size : (j + 1) * size])
            t += 1
            for n, grad in g.items():
                m[n][0] = 0.9 * m[n][0] + 0.1 * grad
                m[n][1] = 0.999 * m[n][1] + 0.001 * grad**2
                p[n] -= rate * (1 - epoch / epochs) * (m[n][0] / (1 - 0.9**t)) / (np.sqrt(m[n][1] / (1 - 0.999**t)) + 1e-8)
    return ByteNetwork(languages, p["e"], [p[f"f{w}"] for w in WIDTHS], p["b"], p["out"], p["ob"])


def held_out(id_col: str = "doc_id") -> Column:
    """crc32 of the id as text is 2 modulo 4; a null id counts as the empty text."""
    return F.crc32(F.coalesce(c(id_col).cast("string"), F.lit("")).cast("binary")) % 4 == 2


def fit(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = 500, per_text: int = 12, seed: int = 4) -> ByteNetwork | None:
    """Fit on about ``per_language`` labelled rows of each language, none of them held out.

    Of each, ``per_text`` windows of WINDOW bytes come from random places of the whole text. The bound on rows is
    for training only; prediction reads all rows and whole texts. Rows labelled ``und``, which is what the
    operator calls a text without a language, teach nothing. None when no row is labelled.
    """
    raw = text_of(text_col).cast("binary")
    usable = df.where(c(lang_col).isNotNull() & ~held_out(id_col) & c(text_col).isNotNull() & (c(lang_col) != "und"))
    lot = F.pmod(F.xxhash64(F.lit(seed), c(id_col), c(text_col)), F.lit(1_000_003)) / 1_000_003.0
    usable = usable.select(c(lang_col).alias("l"), raw.alias("t"), lot.alias("o"), F.xxhash64(text_of(text_col)).alias("h"))
    counts = {r[0]: r[1] for r in usable.groupBy("l").count().collect()}  # a row per language
    if not counts:
        return None
    share = F.lit(0.0)
    for lang, n in counts.items():
        share = F.when(F.col("l") == lang, min(1.0, per_language / n)).otherwise(share)
    room = F.greatest(F.octet_length("t") - F.lit(WINDOW - 1), F.lit(1))
    windows = F.array(*[F.substring("t", F.pmod(F.xxhash64(F.lit(seed + k), "h"), room).cast("int") + 1, F.lit(WINDOW)) for k in range(per_text)])
    drawn = lambda rows: rows.select("l", windows.alias("w"), "o", "h")
    rows = drawn(usable.where(F.col("o") < share)).orderBy("o", "h").limit(2 * per_language * len(counts)).collect()
    if not rows:  # a few rows, of which the lot has taken none
        rows = drawn(usable).orderBy("o", "h").limit(per_language).collect()
    return train([[bytes(x) for x in r["w"]] for r in rows], [r["l"] for r in rows], seed=seed)


def predictor(network: ByteNetwork | None):
    """An Arrow column function: text to struct<lang, score>."""

    def predict(columns: Iterator) -> Iterator:
        import pyarrow as pa

        tables = network.tables() if network else None
        for texts in columns:
            langs, scores = [None] * len(texts), [0.0] * len(texts)
            todo: list[tuple[int, np.ndarray, int]] = []

            def flush():
                logs = np.concatenate([network.window_log_probs(w[k : k + 128], tables) for w in [np.concatenate([x for _, x, _ in todo])] for k in range(0, len(w), 128)])
                sizes = np.concatenate([np.append(np.full(len(x) - 1, WINDOW), n - (len(x) - 1) * WINDOW) for _, x, n in todo])
                begins = np.cumsum([0] + [len(x) for _, x, _ in todo[:-1]])
                mean = np.add.reduceat(logs * sizes[:, None], begins, axis=0) / np.add.reduceat(sizes, begins)[:, None]
                prob = np.exp(mean - mean.max(axis=1, keepdims=True))
                prob /= prob.sum(axis=1, keepdims=True)
                for (i, _, _), q in zip(todo, prob):
                    langs[i], scores[i] = network.languages[int(q.argmax())], float(q.max())
                todo.clear()

            held = 0
            for i, t in enumerate(texts):
                if not t.is_valid or network is None:
                    continue
                b = t.as_buffer().to_pybytes()
                if not b:
                    continue
                w = windows_of(b)
                todo.append((i, w, len(b)))
                held += len(w)
                if held > 4096:
                    flush()
                    held = 0
            if todo:
                flush()
            yield pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(scores, pa.float64())], ["lang", "score"])

    import pyarrow as pa

    def run(columns: Iterator) -> Iterator:
        return give_back(predict(columns))

    run.__annotations__ = {"columns": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return F.arrow_udf(run, "struct<lang: string, score: double>").asNondeterministic()  # lest a filter runs it twice


def identify(df: DataFrame, network: ByteNetwork | None, text_col: str = "text") -> DataFrame:
    """``df`` with lang_pred and score (columns of these names are replaced).

    A text that is null or has no letter is ``und`` with score 1 (0 where it is null); so is all
    when no labelled row could be learned from. Empty tables stay empty.
    """
    ship_texts(df.sparkSession)
    hidden = free_name(df, "__p")
    out = df.select(*without(df, ["lang_pred", "score"]), *_predicted(df, network, text_col, hidden))
    known = c(hidden)["lang"].isNotNull()
    score = F.when(known, c(hidden)["score"]).when(c(hidden)["missing"], 0.0).otherwise(1.0)
    return out.select(*[c(x) for x in out.columns if x != hidden], F.when(known, c(hidden)["lang"]).otherwise("und").alias("lang_pred"), score.alias("score"))


def _predicted(df: DataFrame, network: ByteNetwork | None, text_col: str, name: str) -> list[Column]:
    text = c(text_col).cast("string")
    guess = predictor(network)(F.when(text.rlike(r"\p{L}"), text))
    return [guess.withField("missing", text.isNull()).alias(name)]


def keep_identified(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", least_score: float = LEAST_SCORE) -> DataFrame:
    """``df`` without the rows in which no language can be told: null, empty and letterless texts, and those
    whose best language has a probability under ``least_score``. All columns as they were, whatever their names.
    Without a network all texts with letters stay."""
    network = fit(df, id_col, text_col, lang_col)
    if network is None:
        return df.where(c(text_col).cast("string").rlike(r"\p{L}"))
    ship_texts(df.sparkSession)
    hidden = free_name(df, "__p")
    marked = df.select("*", *_predicted(df, network, text_col, hidden))
    return marked.where(c(hidden)["lang"].isNotNull() & (c(hidden)["score"] >= least_score)).select(*[c(x) for x in df.columns])
