"""Toxicity by a classifier chain of linear models over hashed words, word beginnings and the text's shape.

Categories are predicted one after another. The model of a category sees the text's features and the
probabilities of the categories before it; it is trained with out-of-fold probabilities, so that it
learns how far they can be trusted on texts their models have not seen. Words tell toxic texts; a text's
shape (marks, capitals, repeats) tells poor ones, which is the first link's task.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import c, free_name, without
from .common import give_back, ship_texts, text_of

BUCKETS = 1 << 20
PREFIXES = (4, 5, 6)
#: Share of clean texts on which out-of-fold false alarms are borne.
MOST_FALSE = 0.01
_SPACES = bytes.maketrans(bytes(x for x in range(128) if not chr(x).isalnum()), b" " * sum(not chr(x).isalnum() for x in range(128)))


def terms(text: str) -> set[bytes]:
    """Distinct lower-case words; ASCII marks and digits apart from letters divide like white space."""
    return set(text.lower().encode().translate(_SPACES).split())


def features(text: str) -> np.ndarray:
    """Sorted distinct buckets of the words, and of the first four to six bytes of longer words."""
    digest = xxhash.xxh32_intdigest
    found = set()
    for w in terms(text):
        found.add(digest(w, 10) % BUCKETS)
        for k in PREFIXES:
            if len(w) > k:
                found.add(digest(w[:k], k) % BUCKETS)
    return np.array(sorted(found), np.int64)


#: Numbers of a text's shape.
SHAPE = 7


def shape(text: str) -> tuple[float, ...]:
    """Shares of a text: marks, digits, capitals and white space of its characters; words that are new, that end in a mark, that are one character."""
    n = len(text)
    if not n:
        return (0.0,) * SHAPE
    raw = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    count = np.bincount(np.minimum(raw, 255), minlength=256)
    words = text.split()
    k = max(1, len(words))
    marks = count[_MARKS].sum()
    return (marks / n, count[48:58].sum() / n, count[65:91].sum() / n, count[[32, 9, 10, 11, 12, 13]].sum() / n, len(set(words)) / k, sum(w[-1] in _MARK_SET for w in words) / k, sum(len(w) == 1 for w in words) / k)


_MARKS = np.array([b for b in range(33, 127) if not chr(b).isalnum()])
_MARK_SET = frozenset(map(chr, _MARKS.tolist()))


@dataclass
class Chain:
    categories: list[str]
    picked: np.ndarray  # buckets in use, sorted
    weights: list[np.ndarray]  # per category: features, then the shape, then earlier categories, then the constant
    threshold: float = 0.5  # of the last category

    def probabilities(self, rows: list[np.ndarray], shapes: np.ndarray) -> np.ndarray:
        """Rows are positions in ``picked``."""
        out = np.zeros((len(rows), len(self.categories)))
        for k, w in enumerate(self.weights):
            f = len(self.picked)
            z = np.array([w[r].sum() for r in rows]) + shapes @ w[f : f + SHAPE] + out[:, :k] @ w[f + SHAPE : f + SHAPE + k] + w[-1]
            out[:, k] = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
        return out


class _Rows:
    """Binary features of rows, of which each has few, by row and by column."""

    def __init__(self, owner: np.ndarray, place: np.ndarray, rows: int, width: int):
        self.rows, self.width, self.place = rows, width, place
        self.with_any, self.row_start = np.unique(owner, return_index=True)
        order = np.argsort(place, kind="stable")
        self.owner = owner[order]  # by column
        self.used, self.column_start = np.unique(place[order], return_index=True)

    def times(self, w: np.ndarray) -> np.ndarray:
        out = np.zeros(self.rows)
        if len(self.place):
            out[self.with_any] = np.add.reduceat(w[self.place], self.row_start)
        return out

    def transposed_times(self, v: np.ndarray) -> np.ndarray:
        out = np.zeros(self.width)
        if len(self.place):
            out[self.used] = np.add.reduceat(v[self.owner], self.column_start)
        return out


@dataclass
class _Design:
    """Rows of binary features and a few dense columns."""

    sparse: _Rows
    dense: np.ndarray

    @property
    def width(self) -> int:
        return self.sparse.width

    def times(self, w: np.ndarray) -> np.ndarray:
        return self.sparse.times(w) + self.dense @ w[self.width :]

    def squares(self, v: np.ndarray) -> np.ndarray:
        return np.concatenate([self.sparse.transposed_times(v), (self.dense**2).T @ v])

    def transposed_times(self, v: np.ndarray) -> np.ndarray:
        return np.concatenate([self.sparse.transposed_times(v), self.dense.T @ v])


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _logistic(x: _Design, y: np.ndarray, use: np.ndarray, l2: float, rounds: int = 30) -> np.ndarray:
    """L2-regularised logistic regression on the rows in ``use`` by Newton steps with conjugate gradients.

    Shares of the shape are small numbers, so their weights are held down less; the last column is the constant.
    """
    w = np.zeros(x.width + x.dense.shape[1])
    penalty = np.full(len(w), l2)
    penalty[x.width : x.width + SHAPE] = l2 / 20
    penalty[-1] = 1e-6
    for _ in range(rounds):
        p = _sigmoid(x.times(w))
        g = x.transposed_times((p - y) * use) + penalty * w
        if np.abs(g).max() < 1e-3:
            break
        s = (p * (1 - p) + 1e-9) * use
        scale = x.squares(s) + penalty  # the Hessian's diagonal, by which steps are scaled
        d, r = np.zeros_like(w), -g
        z = r / scale
        q, rz = z.copy(), r @ z
        for _ in range(60):
            hq = x.transposed_times(s * x.times(q)) + penalty * q
            a = rz / (q @ hq)
            d += a * q
            r -= a * hq
            if r @ r < 1e-3 * (g @ g):  # far from the end a rough step is as good
                break
            z = r / scale
            new = r @ z
            q, rz = z + new / rz * q, new
        w += d
    return w


def _pick(flat: np.ndarray, owner: np.ndarray, y: np.ndarray, most: int) -> np.ndarray:
    """Buckets that speak for a category, sorted; ``flat`` are those of the rows ``owner``, ``y`` the labels of all rows, nan where a row is not in use.

    A feature speaks for a category when the share of its texts that have the label, taken at the lower end of its
    confidence interval, closes 15 % of the gap between the label's share of all texts and 1.
    """
    total = np.bincount(flat, minlength=BUCKETS)
    best = np.zeros(BUCKETS)
    seen = np.maximum(total, 1)
    z2 = 1.645**2
    for k in range(y.shape[1]):
        share = np.nanmean(y[:, k]) if len(y) else 0
        if 0 < share < 1:
            p = np.bincount(flat[y[owner, k] > 0], minlength=BUCKETS) / seen
            low = (p + z2 / (2 * seen) - np.sqrt(z2 * (p * (1 - p) / seen + z2 / (4.0 * seen**2)))) / (1 + z2 / seen)
            best = np.maximum(best, np.where(total > 0, (low - share) / (1 - share), 0))
    top = np.sort(np.argsort(-best, kind="stable")[:most])
    return top[best[top] > 0.15]


def choose_threshold(p: np.ndarray, y: np.ndarray, most_false: float = MOST_FALSE) -> float:
    """The threshold of the largest recall less false-alarm rate, with false alarms on at most that share of clean texts.

    It lies half-way between the last text taken and the next; of equally good ones the highest, 0.5 at most.
    """
    bad = y > 0
    if not bad.any() or bad.all():
        return 0.5
    order = np.argsort(-p, kind="stable")
    q = p[order]
    recall, false = np.cumsum(bad[order]) / bad.sum(), np.cumsum(~bad[order]) / (~bad).sum()
    ends = np.append(q[1:] < q[:-1], True) & (false <= most_false)
    if not ends.any():
        return 0.5
    at = int(np.argmax(np.where(ends, recall - false, -np.inf)))
    below = q[at + 1] if at + 1 < len(q) else 0.0
    return float(min(0.5, (q[at] + below) / 2))


def train_chain(rows: list[np.ndarray], shapes: np.ndarray, y: np.ndarray, categories: list[str], most_features: int = 3000, folds: int = 5, l2: float = 2.0, seed: int = 10) -> Chain:
    """Pick the features that speak for a category, fit category by category, and choose the last one's threshold.

    Out-of-fold probabilities come from features picked without the fold, so that false alarms are not counted too low.
    """
    flat = np.concatenate(rows).astype(np.int32) if rows else np.empty(0, np.int32)
    owner = np.repeat(np.arange(len(rows), dtype=np.int32), [len(r) for r in rows])
    fold = np.random.default_rng(seed).permutation(len(rows)) % folds
    earlier, weights, threshold = np.zeros((len(rows), 0)), [], 0.5

    def entries(picked: np.ndarray) -> _Rows:
        place = np.full(BUCKETS, -1, np.int32)
        place[picked] = np.arange(len(picked))
        hit = place[flat] >= 0
        return _Rows(owner[hit], place[flat[hit]], len(rows), len(picked))

    picked = _pick(flat, owner, y, most_features)
    whole = entries(picked)
    parts = []
    for f in range(folds):
        use = fold != f
        parts.append(entries(_pick(flat[use[owner]], owner[use[owner]], np.where(use[:, None], y, np.nan), most_features) if use.any() else picked[:0]))
    for k in range(y.shape[1]):
        dense = np.hstack([shapes, earlier, np.ones((len(rows), 1))])
        out = np.zeros(len(rows))
        for f in range(folds):
            x = _Design(parts[f], dense)
            out[fold == f] = _sigmoid(x.times(_logistic(x, y[:, k], (fold != f) * 1.0, l2)))[fold == f]
        weights.append(_logistic(_Design(whole, dense), y[:, k], np.ones(len(rows)), l2))
        earlier = np.hstack([earlier, out[:, None]])
        threshold = choose_threshold(out, y[:, k])
    return Chain(list(categories), picked, weights, threshold)


def fit(docs: DataFrame, labels: DataFrame, categories: tuple[str, ...] = ("quality", "toxic"), id_col: str = "doc_id", text_col: str = "text", most_rows: int = 3000, seed: int = 10) -> Chain | None:
    """Fit on at most ``most_rows`` labelled rows with whole texts, up to half of them of the last category.

    The bound is for training only. Labels that are null are left out, and so are ids that several labels
    disagree about; of repeated documents the first text in order is taken. None when no label has a text.
    """
    ship_texts(docs.sparkSession)
    ys = [f"y{i}" for i in range(len(categories))]
    usable = labels.select(c(id_col).alias("__id"), *[c(x).cast("double").alias(y) for x, y in zip(categories, ys)]).where(" and ".join([f"{y} is not null" for y in ys] + ["__id is not null"]))
    usable = usable.groupBy("__id").agg(*[F.min(y).alias(y) for y in ys], *[F.max(y).alias(f"{y}_") for y in ys]).where(" and ".join(f"{y} = {y}_" for y in ys)).select("__id", *ys)
    lot = F.xxhash64(F.lit(seed), "__id")
    chosen = None
    for side, bound in ((usable.where(f"{ys[-1]} > 0"), most_rows // 2), (usable.where(f"{ys[-1]} <= 0"), most_rows)):
        some = side.orderBy(lot, "__id").limit(bound)
        chosen = some if chosen is None else chosen.unionByName(some)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            texts = [t.as_py() or "" for t in b.column("__t")]
            f = [features(t).astype("<i4").tobytes() for t in texts]  # bytes: the driver holds all of them
            digest = [xxhash.xxh64_intdigest(t) >> 1 for t in texts]
            s = pa.array([shape(t) for t in texts], pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([b.column("__id"), pa.array(digest, pa.int64()), pa.array(f, pa.binary()), s, *[b.column(y) for y in ys]], ["__id", "h", "f", "s", *ys])

    joined = docs.select(c(id_col).alias("__id"), text_of(text_col).alias("__t")).join(F.broadcast(chosen), "__id")  # at most 1.5 most_rows labels
    kind = docs.schema[id_col].dataType.simpleString()
    found = joined.mapInArrow(run, f"__id {kind}, h long, f binary, s array<double>, " + ", ".join(f"{y} double" for y in ys))
    first = found.groupBy("__id").agg(F.min(F.struct("h", "f", "s", *ys)).alias("x"))  # a row a label, however often the document is there
    rows = first.select("x.*").orderBy("h", *ys).collect()
    if not rows:
        return None
    return train_chain([np.frombuffer(r["f"], "<i4") for r in rows], np.array([r["s"] for r in rows]), np.array([[r[y] for y in ys] for r in rows]), list(categories), seed=seed)


def scorer(chain: Chain):
    """An Arrow column function: whole text to the probability of each category."""

    def score(columns: Iterator) -> Iterator:
        import pyarrow as pa

        digest = xxhash.xxh32_intdigest
        place = {int(b): i for i, b in enumerate(chain.picked)}
        known: dict[bytes, tuple[int, ...]] = {}

        def of(w: bytes) -> tuple[int, ...]:
            got = known.get(w)
            if got is None:
                marks = [digest(w, 10) % BUCKETS, *(digest(w[:k], k) % BUCKETS for k in PREFIXES if len(w) > k)]
                got = tuple(sorted({place[m] for m in marks if m in place}))
                if len(known) < 60_000:
                    known[w] = got
            return got

        for texts in columns:
            rows, shapes = [], np.zeros((len(texts), SHAPE))
            for i, t in enumerate(texts):
                text = t.as_py() or ""
                found: set[int] = set()
                found.update(*map(of, terms(text)))
                rows.append(np.fromiter(found, np.int64, len(found)))
                shapes[i] = shape(text)
            p = chain.probabilities(rows, shapes)
            yield pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1, dtype=np.int32) * p.shape[1]), pa.array(p.ravel()))

    import pyarrow as pa

    def run(columns: Iterator) -> Iterator:
        return give_back(score(columns))

    run.__annotations__ = {"columns": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return F.arrow_udf(run, "array<double>").asNondeterministic()


def rate(df: DataFrame, chain: Chain | None, text_col: str = "text", threshold: float | None = None, categories: tuple[str, ...] = ("quality", "toxic")) -> DataFrame:
    """``df`` with p_<category> for each category and is_toxic, the last one at ``threshold`` (the chain's, if None) or more.

    Columns of these names are replaced. Null and empty texts have no words: never toxic unless the
    constant says so. Without a trained chain the probabilities of ``categories`` are null and nothing is toxic.
    """
    names = [f"p_{x}" for x in (chain.categories if chain else categories)]
    new = [*names, "is_toxic"]
    if chain is None:
        return df.select(*without(df, new), *[F.lit(None).cast("double").alias(n) for n in names], F.lit(False).alias("is_toxic"))
    ship_texts(df.sparkSession)
    hidden = free_name(df, "__p")
    out = df.select(*without(df, new), scorer(chain)(text_of(text_col)).alias(hidden))
    level = chain.threshold if threshold is None else threshold
    return out.select(*[c(x) for x in out.columns if x != hidden], *[c(hidden)[i].alias(n) for i, n in enumerate(names)], (c(hidden)[len(names) - 1] >= level).alias("is_toxic"))


def drop_toxic(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``df`` without the rows rated toxic by a chain trained on ``labels``; all columns as they were, whatever their names."""
    chain = fit(df, labels, id_col=id_col, text_col=text_col)
    if chain is None:
        return df
    hidden = free_name(df, "__p")
    rated = df.withColumn(hidden, scorer(chain)(text_of(text_col)))
    return rated.where(c(hidden)[len(chain.categories) - 1] < chain.threshold).select(*[c(x) for x in df.columns])
