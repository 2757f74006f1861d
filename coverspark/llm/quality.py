"""Document quality by gradient-boosted histogram trees over text statistics.

The statistics of whole texts are computed in numpy batches, the trees are
complete binary trees of one depth stored as flat arrays, and scoring walks
all trees for a whole batch with array indexing.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import hash_share, held_out
from .textkernels import Words, in_chunks, squeezed

# fixed values: the byte groups whose shares are counted
_GROUPS = {
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "lower": b"abcdefghijklmnopqrstuvwxyz",
    "digit": b"0123456789",
    "space": b" ",
    "other_space": b"\t\r\x0b\x0c",
    "line": b"\n",
    "stop": b".?",
    "exclaim": b"!",
    "comma": b",;:",
    "quote": b"'\"`()",
    "sign": b"#$%&*@^~",
    "bar": b"|/\\_-+=",
    "bracket": b"<>[]{}",
    "control": bytes(range(9)) + bytes(range(14, 32)) + b"\x7f",
    "wide": bytes(range(128, 256)),
}
FEATURES = ["log_bytes", "log_words", "log_lines", *_GROUPS, "word_mean", "word_std", "word_max", "distinct_words", "top_word", "twice_in_a_row", "distinct_pairs", "sign_end", "distinct_lines", "line_words"]
_SHARES = np.zeros((256, len(_GROUPS)))
for _k, _g in enumerate(_GROUPS.values()):
    _SHARES[np.frombuffer(_g, np.uint8), _k] = 1
_ODD = np.uint64(0x9E3779B97F4A7C15)


def word_hashes(words: Words) -> np.ndarray:
    """A 64-bit hash of each word, from all its bytes and their places."""
    size = words.end - words.start
    if not len(size):
        return np.zeros(0, np.uint64)
    first = np.cumsum(size) - size
    place = np.arange(int(size.sum())) - np.repeat(first, size)
    byte = words.buf[np.repeat(words.start, size) + place].astype(np.uint64) + np.uint64(1)
    with np.errstate(over="ignore"):
        power = np.cumprod(np.full(int(size.max()) + 1, _ODD, np.uint64))
        return mixed(np.add.reduceat(byte * power[place], first))


def mixed(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return h ^ (h >> np.uint64(31))


def statistics(texts: list[str | None]) -> np.ndarray:
    """(texts, FEATURES); zeros for a null or empty text."""
    out = np.zeros((len(texts), len(FEATURES)))
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    plain = [squeezed(t) for t in texts]
    for a, z in in_chunks(plain):
        words = Words(plain[a:z])
        hashes = word_hashes(words)
        size = (words.end - words.start).astype(float)
        last = _SHARES[words.buf[words.end - 1]] if len(size) else np.zeros((0, len(_GROUPS)))
        signed = last[:, [list(_GROUPS).index(g) for g in ("sign", "exclaim", "bar")]].sum(axis=1)
        for k in range(a, z):
            if not raw[k]:
                continue
            i, n = words.first[k - a], words.count[k - a]
            bytes_ = np.bincount(np.frombuffer(raw[k], np.uint8), minlength=256)
            lines = raw[k].split(b"\n")
            row = [np.log1p(len(raw[k])), np.log1p(n), np.log1p(len(lines)), *(bytes_ @ _SHARES / len(raw[k]))]
            if n:
                h, s = hashes[i : i + n], size[i : i + n]
                ordered = np.sort(h)
                edge = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1], [True])))
                with np.errstate(over="ignore"):
                    pair = np.sort(h[1:] + h[:-1] * _ODD)
                row += [s.mean(), s.std(), s.max(), (len(edge) - 1) / n, np.diff(edge).max() / n]
                row += [(h[1:] == h[:-1]).mean(), (1 + (pair[1:] != pair[:-1]).sum()) / len(pair)] if n > 1 else [0.0, 1.0]
                row += [signed[i : i + n].mean()]
            else:
                row += [0.0] * 8
            out[k] = [*row, len(set(lines)) / len(lines), n / len(lines)]
    return out


@dataclass(frozen=True)
class Trees:
    """Complete trees of one depth: node k has children 2k+1 and 2k+2."""

    depth: int
    base: float
    feature: np.ndarray  # (trees, 2**depth - 1)
    threshold: np.ndarray  # go right if the value is greater
    leaf: np.ndarray  # (trees, 2**depth)

    def score(self, x: np.ndarray) -> np.ndarray:
        margin = np.full(len(x), self.base)
        rows = np.arange(len(x))
        for f, t, v in zip(self.feature, self.threshold, self.leaf):
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (x[rows, f[at]] > t[at])
            margin += v[at - (2**self.depth - 1)]
        return 1 / (1 + np.exp(-np.clip(margin, -40, 40)))


def fit(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, min_weight: float = 3.0, penalty: float = 1.0) -> Trees:
    """Logistic boosting.  One class only, or no rows: a constant score."""
    share = (y.sum() + 0.5) / (len(y) + 1.0)
    base = float(np.log(share / (1 - share)))
    inner, leaves = 2**depth - 1, 2**depth
    if len(y) == 0 or y.min() == y.max():
        return Trees(depth, base, np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, leaves)))
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1])) for j in range(x.shape[1])]
    code = np.stack([np.searchsorted(c, x[:, j]) for j, c in enumerate(cuts)], axis=1)
    columns = x.shape[1]
    flat = code + np.arange(columns) * bins
    margin = np.full(len(y), base)
    features, thresholds, values = [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, p * (1 - p)
        node = np.zeros(len(y), np.int64)
        f_of, t_of = np.zeros(inner, np.int64), np.full(inner, np.inf)
        for level in range(depth):
            width = 2**level
            key = (node[:, None] * (columns * bins) + flat).ravel()
            sums = [np.bincount(key, np.repeat(w, columns), width * columns * bins).reshape(width, columns, bins).cumsum(axis=2) for w in (g, h)]
            total = [s[:, :1, -1:] for s in sums]
            right = [t - s for t, s in zip(total, sums)]
            gain = sums[0] ** 2 / (sums[1] + penalty) + right[0] ** 2 / (right[1] + penalty) - total[0] ** 2 / (total[1] + penalty)
            gain[(sums[1] < min_weight) | (right[1] < min_weight)] = -1.0
            best = gain.reshape(width, -1).argmax(axis=1)
            bf, bb = best // bins, best % bins
            ok = gain.reshape(width, -1)[np.arange(width), best] > 1e-9
            for k in range(width):
                if ok[k] and bb[k] < len(cuts[bf[k]]):
                    f_of[width - 1 + k], t_of[width - 1 + k] = bf[k], cuts[bf[k]][bb[k]]
            at = width - 1 + node
            node = 2 * node + (x[np.arange(len(y)), f_of[at]] > t_of[at])
        gs, hs = np.bincount(node, g, leaves), np.bincount(node, h, leaves)
        v = -rate * gs / (hs + penalty)
        margin += v[node]
        features.append(f_of)
        thresholds.append(t_of)
        values.append(v)
    return Trees(depth, base, np.stack(features), np.stack(thresholds), np.stack(values))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_rows: int = 12_000) -> Trees:
    """Fits to about ``max_rows`` labelled documents outside the held-out
    third, chosen by a hash of the id.  Null labels and ids are left out; of
    several labels of one id the smallest counts, and of several texts of one id one."""
    usable = labels.filter(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col)).select(F.col(id_col).alias("id"), F.col(label_col).alias("label"))
    n = usable.count()
    if not n:
        return fit(np.zeros((0, len(FEATURES))), np.zeros(0))
    few = usable.filter(hash_share(F.col("id")) < max_rows / n).groupBy("id").agg(F.min("label").alias("label"))
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(few), "id")  # about max_rows rows
    rows = rows.groupBy("id", "label").agg(F.min_by("text", F.xxhash64("text")).alias("text"))  # one text an id
    got = rows.select("id", "label", _measured(F.col("text")).alias("x")).collect()
    got = sorted(got, key=lambda r: (r["id"], r["x"]))
    return fit(np.array([r["x"] for r in got], float).reshape(-1, len(FEATURES)), np.array([r["label"] for r in got], float))


def _measured(text: Column) -> Column:
    @F.pandas_udf("array<double>")
    def of(texts: pd.Series) -> pd.Series:
        return pd.Series(list(statistics([t if isinstance(t, str) else None for t in texts])))

    return of(text)


def quality_score(docs: DataFrame, model: Trees, text_col: str = "text") -> Column:
    """The score of a whole text, from 0 to 1; null and empty texts are scored by all-zero statistics."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def of(texts: pd.Series) -> pd.Series:
        return pd.Series(shared.value.score(statistics([t if isinstance(t, str) else None for t in texts])))

    return of(F.col(text_col))
