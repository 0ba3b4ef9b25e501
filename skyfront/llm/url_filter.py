"""URL filter: explicit host and path rules, and for the rest logistic regression on hashed n-grams.

The model is trained from a small table of labelled URLs, by default one that lists of words make. Weights
are stored as whole millionths, so a score is an exact sum of integers and reads the same in any engine; scoring
is DataFrame functions only.
"""

from __future__ import annotations

import hashlib
import re
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import c, free_name, without

SIZES = (3, 4, 5)
BUCKETS = 4096
UNIT = 1_000_000

#: (rule, verdict): a rule is a host, then the beginning of a path.
RULES = (("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), ("org/fr/", "allow"))

#: Words of unwanted hosts: advertising and tracking, adult, gambling, lures, drugs and loans, fraud, illegal copies.
UNWANTED = "ads adserver banner popup tracker track click clickbait affiliate adult xxx sex porn cams nude escort dating casino poker slots bet bets betting jackpot lottery gamble win winner prize free bonus cheap deals discount coupons pills viagra pharma meds loans payday credit cash money spam scam phish malware fake replica crypto bitcoin doubler miracle diet warez crack keygen torrent leaks farm seo".split()
#: Words of ordinary hosts.
ORDINARY = "city town river garden library museum school university college journal archive history science research health weather travel cooking recipes music sports football chess news daily times post press radio books shop store market bank hotel airport station union council forum wiki docs blog home family kitchen bakery bicycle camera photo design studio software cloud data open source community church theatre cinema film art gallery law court tax energy water forest mountain island beach harbour bridge tower castle village farmhouse trackside winter freedom express".split()
#: Frequent letter pairs, for names that are no words.
PAIRS = "th he in er an re on at en nd ti es or te of ed is it al ar st to nt ng se ha as ou io le ve co me de hi ri ro ic ne ea ra ce li ch ll be ma si om ur".split()
UNWANTED_PATHS = ("/buy-now/cheap", "/free/casino/bonus", "/xxx/live", "/win/prize", "/pills/discount")
ORDINARY_PATHS = ("/en/123", "/de/456.html", "/fr/789/", "/es/12", "/about", "/articles/2020/05/story", "/en/7", "/", "")


def labelled_urls(names: int = 600, seed: int = 5) -> list[tuple[str, int]]:
    """(url, unwanted 0 or 1): unwanted words alone and in pairs, ordinary words alone and in pairs, and names of letter pairs, over a few hosts and paths."""
    rng = np.random.default_rng(seed)
    pick = lambda x: x[int(rng.integers(len(x)))]
    hosts = [(w, 1) for w in UNWANTED] + [(f"{a}{pick(('-', '-', ''))}{pick(UNWANTED)}", 1) for a in UNWANTED for _ in range(6)] + [(f"{a}-{pick(ORDINARY)}", 1) for a in UNWANTED]
    hosts += [(w, 0) for w in ORDINARY] + [(f"{a}{pick(('-', '-', ''))}{pick(ORDINARY)}", 0) for a in ORDINARY for _ in range(4)]
    hosts += [("".join(pick(PAIRS) for _ in range(int(rng.integers(2, 5)))), 0) for _ in range(names)]
    rows = [(f"http://{pick(('', '', 'www.', 'm.', 'blog.'))}{h}.example.{pick(('com', 'org', 'net'))}{pick(ORDINARY_PATHS)}", y) for h, y in hosts]
    return rows + [(f"http://{h}.example.{pick(('com', 'org', 'net'))}{pick(UNWANTED_PATHS)}", 1) for h, y in hosts[::7] if not y]


def parts_of(url: str | None) -> tuple[str, str]:
    """Host and path as :func:`host_of` and :func:`path_of` give them."""
    m = re.match(r"(?s:.*?)://([^/?#]*)([^?#]*)", url or "")
    return (re.sub("[A-Z]", lambda x: x[0].lower(), m[1]), m[2]) if m else ("", "")


def grams(host: str, path: str) -> list[int]:
    """Buckets of the n-grams of ^host$ and of ^path$, repeats included."""
    found = []
    for mark, part in (("h", host), ("p", path)):
        s = f"^{part}$"
        found += [int(hashlib.md5(f"{mark}{s[i : i + n]}".encode()).hexdigest()[:3], 16) for n in SIZES for i in range(len(s) - n + 1)]
    return found


def train(rows: list[tuple[str, int]], rounds: int = 200, rate: float = 0.3, l2: float = 1e-3) -> tuple[int, ...]:
    """Weights in millionths, one per bucket, the constant last, from (url, 0 or 1). Batch gradient descent with AdaGrad steps; rows in any order."""
    rows = sorted(set((u or "", int(y > 0)) for u, y in rows))
    found = [grams(*parts_of(u)) for u, _ in rows]
    place, owner = np.array([g for f in found for g in f], np.int64), np.repeat(np.arange(len(rows)), [len(f) for f in found])
    y = np.array([y for _, y in rows], float)
    w, seen = np.zeros(BUCKETS + 1), np.full(BUCKETS + 1, 1e-8)
    for _ in range(rounds if len(rows) else 0):
        z = np.bincount(owner, weights=w[place], minlength=len(rows)) + w[-1]
        d = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / len(rows)
        g = np.append(np.bincount(place, weights=d[owner], minlength=BUCKETS), d.sum()) + l2 * w
        seen += g * g
        w -= rate * g / np.sqrt(seen)
    return tuple(round(float(x) * UNIT) for x in w)


def fit(labelled: DataFrame, url_col: str = "url", label_col: str = "label", most_rows: int = 20_000, seed: int = 5) -> tuple[int, ...]:
    """Weights for :func:`judge` from a table of URLs and labels (0 wanted, above 0 unwanted), of at most ``most_rows`` rows drawn by hash; null labels teach nothing."""
    rows = labelled.where(c(label_col).isNotNull()).select(c(url_col).cast("string").alias("u"), (c(label_col) > 0).cast("int").alias("y")).distinct()
    return train([tuple(r) for r in rows.orderBy(F.xxhash64(F.lit(seed), "u"), "u", "y").limit(most_rows).collect()])


def predicted(urls: list[str | None], weights: tuple[int, ...]) -> list[bool]:
    """Whether the model alone calls each URL unwanted."""
    return [sum(weights[g] for g in grams(*parts_of(u))) + weights[-1] >= 0 for u in urls]


@lru_cache(1)
def model() -> tuple[int, ...]:
    """The weights from :func:`labelled_urls`."""
    return train(labelled_urls())


def host_of(url: Column) -> Column:
    """What follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z in small letters; else empty."""
    raw = F.regexp_extract(url, r"^(?s:.*?)://([^/?#]*)", 1)
    return F.translate(F.coalesce(raw, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"^(?s:.*?)://[^/?#]*([^?#]*)", 1), F.lit(""))


def score(host: Column, path: Column, weights: tuple[int, ...]) -> Column:
    """The logit in millionths."""
    # literals fold into one array once; an array built by a function would be built for every gram
    table = F.expr(f"array({', '.join(f'{w}L' for w in weights[:-1])})")

    def pieces(mark: str, s: Column) -> list[Column]:
        marked = F.concat(F.lit("^"), s, F.lit("$"))
        found = []
        for n in SIZES:
            places = F.when(F.length(marked) >= n, F.sequence(F.lit(1), F.length(marked) - (n - 1))).otherwise(F.array().cast("array<int>"))
            found.append(F.transform(places, lambda i: F.concat(F.lit(mark), F.substring(marked, i, F.lit(n)))))  # noqa: B023
        return found

    every = F.concat(*pieces("h", host), *pieces("p", path))
    bucket = lambda g: F.conv(F.substring(F.md5(g.cast("binary")), 1, 3), 16, 10).cast("int")
    return F.aggregate(every, F.lit(weights[-1]).cast("long"), lambda a, g: a + F.get(table, bucket(g)))


def judge(df: DataFrame, url_col: str = "url", rules: tuple[tuple[str, str], ...] = RULES, weights: tuple[int, ...] | None = None) -> DataFrame:
    """``df`` with host, path, rule, verdict (allow or block) and logit_millionths; such columns are replaced.

    A rule fits its host and all subdomains when the URL's path starts with the rule's; of several the
    longest wins (of equal lengths the first). Without a rule the model decides: block from logit 0
    on. A null URL or one without ``://`` has empty host and path, which the model judges.
    """
    new = ["host", "path", "rule", "verdict", "logit_millionths"]
    hidden = free_name(df, "__url")
    out = df.select(*without(df, new), c(url_col).cast("string").alias(hidden)).withColumn("host", host_of(c(hidden))).withColumn("path", path_of(c(hidden))).drop(c(hidden))
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for r, v in sorted(rules[::-1], key=lambda x: len(x[0])):  # the last to match is the longest, of equals the first given
        host, slash, rest = r.partition("/")
        fits = ((F.col("host") == host) | F.col("host").endswith(f".{host}")) & F.col("path").startswith(slash + rest)
        rule, verdict = F.when(fits, r).otherwise(rule), F.when(fits, v).otherwise(verdict)
    logit = score(F.col("host"), F.col("path"), weights or model())
    out = out.withColumn("rule", rule).withColumn("logit_millionths", logit)
    return out.withColumn("verdict", F.coalesce(verdict, F.when(F.col("logit_millionths") >= 0, "block").otherwise("allow")))


def judge_sql(table: str = "pages", id_col: str = "page_id", url_col: str = "url") -> str:
    """The same in DuckDB SQL, for :data:`RULES` and the trained weights."""
    weights = model()
    lists = []
    for mark, s in (("h", "host"), ("p", "path")):
        m = f"('^' || {s} || '$')"
        for n in SIZES:
            lists.append(f"list_transform(range(1, length({m}) - {n - 2}), lambda i: '{mark}' || substr({m}, i, {n}))")
    rules = sorted(RULES, key=lambda x: -len(x[0]))
    fits = lambda r: f"(host = '{r.partition('/')[0]}' OR ends_with(host, '.{r.partition('/')[0]}')) AND starts_with(path, '/{r.partition('/')[2]}')"
    case = lambda k: "CASE " + " ".join(f"WHEN {fits(r[0])} THEN '{r[k]}'" for r in rules) + " END"
    return f"""
WITH w AS MATERIALIZED (SELECT unnest(range({BUCKETS})) AS b, unnest([{", ".join(map(str, weights[:-1]))}]) AS v),
parts AS (SELECT {id_col}, coalesce(translate(regexp_extract({url_col}, '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
  coalesce(regexp_extract({url_col}, '^(?s:.*?)://[^/?#]*([^?#]*)', 1), '') AS path FROM {table}),
g AS (SELECT host, path, unnest(list_concat({", ".join(lists)})) AS gram FROM (SELECT DISTINCT host, path FROM parts)),
s AS (SELECT host, path, sum(v) AS v FROM g JOIN w ON w.b = CAST('0x' || substr(md5(gram), 1, 3) AS INTEGER) GROUP BY ALL)
SELECT {id_col}, host, path, {case(0)} AS rule, CAST(coalesce(s.v, 0) + {weights[-1]} AS BIGINT) AS logit_millionths,
  coalesce({case(1)}, CASE WHEN coalesce(s.v, 0) + {weights[-1]} >= 0 THEN 'block' ELSE 'allow' END) AS verdict
FROM parts LEFT JOIN s USING (host, path)"""
