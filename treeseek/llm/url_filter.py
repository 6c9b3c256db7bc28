"""URL filter: rules first, then logistic regression on hashed character n-grams.

Host and path give their own n-grams (with marks at both ends), hashed into
``2**BITS`` weights. The model is fitted on a small labelled URL table; the
built-in one is generated from the word lists below and from invented neutral
names, and may be replaced; it has no part in the tables that are judged.

Defined results: the host is what follows the first ``://`` up to ``/ ? #`` or
the end, A-Z lower-cased; the path goes on up to ``?``, ``#`` or the end. A null
url or one without ``://`` has an empty host and path, fits no rule and is
judged by the model's bias (allow). Of fitting rules the longest wins. Repeated
rows are judged each, an empty table gives no rows; a carried column that is
named like a result comes back as ``<name>_in``.
"""

from __future__ import annotations

import functools
import itertools
import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytewords as B
from .rows import mapped, unpacked

BITS = 16
SIZES = (3, 4, 5)
_U = np.uint64

#: Rules as (verdict, host and path).
RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]

#: What the built-in labelled table is made of.
UNWANTED = ["casino", "bets", "betting", "poker", "slots", "jackpot", "pills", "viagra", "pharma-cheap", "payday-loan", "free-spins", "xxx-cams", "adult-dating", "replica-watches", "warez", "keygen", "win-prize", "free-iphone", "crypto-double", "lottery",
            "adult-videos", "adult", "ads", "ads-server", "adtracker", "tracking", "popups", "malware", "phishing", "ads-click", "track-pixel", "spam-links", "spammy-seo", "link-farm", "content-farm"]
UNWANTED_WITH = ["win", "free", "cheap", "best", "online", "hot"]
WANTED = ["news", "library", "museum", "garden", "weather", "recipes", "science", "history", "travel", "school", "football", "music", "university", "hospital", "railway", "council", "theatre", "bakery", "choir", "archive"]
#: Neutral names are put together from these; no list of real hosts takes part.
ONSETS = ["", "b", "c", "d", "f", "g", "h", "j", "k", "l", "m", "n", "p", "r", "s", "t", "v", "w", "z", "br", "ch", "cl", "dr", "fl", "gr", "pr", "qu", "sch", "sh", "sl", "st", "str", "th", "thr", "tr", "wh"]
VOWELS = ["a", "e", "i", "o", "u", "ai", "au", "ea", "ei", "ie", "io", "ou", "ue", ""]
CODAS = ["", "", "", "l", "m", "n", "r", "s", "t", "ch", "ck", "ld", "ly", "nd", "ng", "nt", "rd", "rn", "ss", "st", "th"]
NEUTRAL = 2000
SUBDOMAINS = ["", "www.", "blog.", "m."]
ENDS = ["example.com", "example.net", "example.org"]
PATHS = ["/en/12", "/fr/481", "/de/77.html", "/es/9021/", "/about", "/2024/05/story", ""]
UNWANTED_PATHS = [*PATHS, "/bonus", "/play-now", "/buy"]


def neutral_names(n: int, seed: int) -> list[str]:
    """Invented names of one to four syllables, some joined by a hyphen; those that hold an unwanted word are left out."""
    rng, out = random.Random(seed), []
    syllable = lambda: rng.choice(ONSETS) + rng.choice(VOWELS) + rng.choice(CODAS)
    while len(out) < n:
        name = rng.choice(["", "", "", "-"]).join("".join(syllable() for _ in range(rng.randint(1, 2))) or "x" for _ in range(rng.randint(1, 2)))
        if len(name) > 2 and not any(part in name for word in UNWANTED for part in word.split("-")):
            out.append(name)
    return out


def builtin_table(seed: int = 5) -> list[tuple[str, int]]:
    """Labelled URLs (1: unwanted) from the lists above and invented neutral names."""
    out = []
    for i, (word, extra, sub, end) in enumerate(itertools.product(UNWANTED, UNWANTED_WITH, SUBDOMAINS, ENDS)):
        name = [word, f"{word}-{extra}", f"{extra}-{word}"][i % 3]
        out.append((f"http{'s' * (i % 2)}://{sub}{name}.{end}{UNWANTED_PATHS[i % 10]}", 1))
    for i, (word, sub, end) in enumerate(itertools.product(WANTED, SUBDOMAINS, ENDS)):
        out.append((f"http{'s' * (i % 2)}://{sub}{word}.{end}{PATHS[i % 7]}", 0))
    for i, name in enumerate(neutral_names(NEUTRAL, seed)):
        out.append((f"http{'s' * (i % 2)}://{SUBDOMAINS[i % 4]}{name}.{ENDS[i % 3]}{PATHS[i % 7]}", 0))
    return out


def parts(url: str | None) -> tuple[str, str]:
    """Host and path."""
    head, mark, rest = (url or "").partition("://")
    if not mark:
        return "", ""
    for stop in "?#":
        rest = rest.partition(stop)[0]
    host, slash, path = rest.partition("/")
    return host.translate(_LOWER), slash + path


_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def _features(hosts: list[str], paths: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Weight numbers of all n-grams of all rows, and the bounds of each row."""
    rows, spots = [], []
    for salt, texts in enumerate((hosts, paths)):
        raw = [b"^" + t.encode("utf-8", "surrogatepass") + b"$" if t else b"" for t in texts]
        of = np.concatenate([[0], np.cumsum([len(r) for r in raw])])
        h = B.mix((np.frombuffer(b"".join(raw), dtype=np.uint8).astype(_U) + _U(1)) * _U(0x9E3779B97F4A7C15))
        for k in SIZES:
            at, g = B.gram_hashes(h, of, k)
            rows.append(np.searchsorted(of, at, "right") - 1)
            spots.append(B.mix(g + _U(1000 * salt + k)) >> _U(64 - BITS))
    row, spot = np.concatenate(rows), np.concatenate(spots).astype(np.int64)
    order = np.argsort(row, kind="stable")
    return spot[order], np.searchsorted(row[order], np.arange(len(hosts) + 1))


class Model:
    """Weights and bias; a row's n-grams count with their mean, scaled by the root of their number."""

    def __init__(self, weights: np.ndarray, bias: float):
        self.weights, self.bias = weights, bias

    def score(self, hosts: list[str], paths: list[str]) -> np.ndarray:
        spot, of = _features(hosts, paths)
        sums = np.concatenate([[0.0], np.cumsum(self.weights[spot])])
        odds = self.bias + (sums[of[1:]] - sums[of[:-1]]) / np.sqrt(np.maximum(np.diff(of), 1))
        return 1 / (1 + np.exp(-np.clip(odds, -30, 30)))


def gradient(w: np.ndarray, bias: float, spot: np.ndarray, of: np.ndarray, y: np.ndarray, even: np.ndarray) -> np.ndarray:
    """Slope of the weighed log-likelihood in the weights."""
    row = np.repeat(np.arange(len(y)), np.diff(of))
    scale = (1 / np.sqrt(np.maximum(np.diff(of), 1)))[row]
    odds = bias + np.bincount(row, w[spot] * scale, len(y))
    slope = (y - 1 / (1 + np.exp(-odds))) * even
    return np.bincount(spot, slope[row] * scale, len(w))


def fit(table: list[tuple[str, int]], rounds: int = 300, rate: float = 2.0, ridge: float = 2e-4) -> Model:
    """Logistic regression by gradient descent over the whole (small) table."""
    split = [parts(u) for u, _ in table]
    y = np.array([v for _, v in table], dtype=np.float64)
    even = np.where(y > 0.5, 0.4 / max(y.sum(), 1), 0.6 / max((1 - y).sum(), 1))  # whatever the table's mix, four in ten are unwanted
    spot, of = _features([h for h, _ in split], [p for _, p in split])
    w, bias = np.zeros(1 << BITS), -1.0
    for _ in range(rounds):
        w += rate * (gradient(w, bias, spot, of, y, even) * 10 - ridge * w)
    return Model(w, bias)


@functools.cache
def builtin_model() -> Model:
    return fit(builtin_table())


def by_host(rules: list[tuple[str, str]]) -> dict[str, list[tuple[str, str, str]]]:
    """Rules of each host as (path, rule, verdict), longest first."""
    out: dict[str, list[tuple[str, str, str]]] = {}
    for verdict, rule in rules:
        host, slash, path = rule.partition("/")
        out.setdefault(host, []).append((slash + path, rule, verdict))
    return {h: sorted(v, key=lambda x: -len(x[1])) for h, v in out.items()}


def rule_for(rules: dict[str, list[tuple[str, str, str]]], host: str, path: str) -> tuple[str, str] | None:
    """The longest rule that fits, and its verdict."""
    best, at = None, 0
    while host and at >= 0:
        found = next(((r, v) for p, r, v in rules.get(host[at:], ()) if path.startswith(p)), None)
        if found and (best is None or len(found[0]) > len(best[0])):
            best = found
        dot = host.find(".", at)
        at = dot + 1 if dot >= 0 else -1
    return best


def judge(pages: DataFrame, carry: list[str], url: str = "url", rules: list[tuple[str, str]] = RULES, model: Model | None = None, threshold: float = 0.5) -> DataFrame:
    """``carry, host, path, rule, verdict, score`` for every row."""
    sent = pages.sparkSession.sparkContext.broadcast((model or builtin_model(), by_host(rules)))

    def run(urls: pa.Array) -> Iterator[list[pa.Array]]:
        own, table = sent.value
        split = [parts(u) for u in urls.to_pylist()]
        hosts, paths = [h for h, _ in split], [p for _, p in split]
        score = own.score(hosts, paths)
        found = [rule_for(table, h, p) for h, p in split]
        verdict = [f[1] if f else "block" if s >= threshold else "allow" for f, s in zip(found, score.tolist(), strict=True)]
        yield [pa.array(hosts, pa.string()), pa.array(paths, pa.string()), pa.array([f[0] if f else None for f in found], pa.string()), pa.array(verdict, pa.string()), pa.array(score)]

    results = "host string, path string, rule string, verdict string, score double"
    return unpacked(mapped(pages, carry, F.col(f"`{url}`").cast("string"), run, results), carry, [r.split()[0] for r in results.split(", ")])
