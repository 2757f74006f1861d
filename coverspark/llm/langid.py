"""Language identification by prediction with partial matching over bytes.

One variable-order context tree per language, up to three bytes deep, with
escape counts equal to the number of distinct followers and full exclusion.
After training the trees are frozen, so the probability of every byte after
every kept context can be tabulated; scoring a text is then one table lookup a
byte, and the sum is the exact code length under each language's model.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import hash_share, held_out
from .textkernels import CHUNK_BYTES, in_chunks, release

ORDER = 3
UNKNOWN = "und"


@dataclass(frozen=True)
class PpmModel:
    """Frozen code lengths in bits: ``bits[row(context) * symbols + symbol]``."""

    languages: tuple[str, ...]
    symbol: np.ndarray  # of each byte value; 0 for bytes never seen in training
    row: np.ndarray  # of each packed context of three symbols
    bits: np.ndarray  # (rows * symbols, languages), float32
    symbols: int

    def code_lengths(self, texts: list[bytes]) -> np.ndarray:
        """(texts, languages): exact bits to code each whole text."""
        out = np.zeros((len(texts), len(self.languages)))
        c = self.symbols
        for a, z in in_chunks(texts, CHUNK_BYTES // 4):
            size = np.array([len(t) for t in texts[a:z]])
            if not size.sum():
                continue
            pad = b"\x00" * ORDER
            raw = np.frombuffer(pad + pad.join(texts[a:z]), np.uint8)
            at = np.cumsum(size + ORDER) - size
            own = np.ones(len(raw), bool)
            for k in range(ORDER):
                own[at - 1 - k] = False
            s = np.where(own, self.symbol[raw], 0).astype(np.int64)
            context = (s[:-3] * c + s[1:-2]) * c + s[2:-1]
            cost = self.bits[self.row[context].astype(np.int64) * c + s[3:]]
            cost[~own[3:]] = 0.0
            full = np.flatnonzero(size)
            out[a + full] = np.add.reduceat(cost, at[full] - ORDER, axis=0, dtype=np.float64)
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """The language of the shortest code and its posterior share."""
        bits = self.code_lengths([_bytes(t) for t in texts])
        best = bits.argmin(axis=1)
        share = 1.0 / np.exp2(-(bits - bits.min(axis=1, keepdims=True))).sum(axis=1)
        return [self.languages[k] for k in best], share


def _bytes(text: str | None) -> bytes:
    return (text or "").lower().encode("utf-8", "surrogatepass")


def _blend(counts: np.ndarray, lower: np.ndarray) -> np.ndarray:
    """One order of the tree: followers by their counts, the rest through the
    escape to ``lower``, from which the followers are excluded."""
    seen = counts > 0
    total, kinds = counts.sum(axis=1, keepdims=True), seen.sum(axis=1, keepdims=True)
    rest = np.where(seen, 0.0, lower).sum(axis=1, keepdims=True)
    with np.errstate(divide="ignore", invalid="ignore"):
        escape = np.where(rest > 0, kinds / (total + kinds), 0.0)
        share = np.where(seen, counts / (total + np.where(rest > 0, kinds, 0)), escape * lower / rest)
    return np.where(total > 0, np.nan_to_num(share), lower)


def fit(rows: Iterable[tuple[str, str]], max_contexts: int = 24_000) -> PpmModel:
    """Trees of (text, language) rows.  ``max_contexts`` bounds the model: the
    three-byte contexts with the largest shares of their language's text are
    tabulated, whatever the language's size; rarer ones code by their two-byte suffix."""
    by: dict[str, list[bytes]] = {}
    for text, lang in rows:
        by.setdefault(lang, []).append(_bytes(text))
    languages = tuple(sorted(by))
    used = np.zeros(256, bool)
    for texts in by.values():
        for t in texts:
            used[np.unique(np.frombuffer(t, np.uint8))] = True
    symbol = np.zeros(256, np.int64)
    symbol[used] = np.arange(1, used.sum() + 1)
    c = int(used.sum()) + 1
    grams: dict[str, tuple[np.ndarray, np.ndarray]] = {}
    for lang, texts in by.items():
        streams = [np.concatenate((np.zeros(ORDER, np.int64), symbol[np.frombuffer(t, np.uint8)])) for t in texts if t]
        s = np.concatenate(streams) if streams else np.zeros(ORDER, np.int64)
        key = ((s[:-3] * c + s[1:-2]) * c + s[2:-1]) * c + s[3:]
        grams[lang] = np.unique(key[s[3:] > 0], return_counts=True)
    contexts, inverse = np.unique(np.concatenate([k // c for k, _ in grams.values()] or [np.zeros(0, np.int64)]), return_inverse=True)
    share = [n / n.sum() if len(n) else n for _, n in grams.values()]
    weight = np.bincount(inverse, np.concatenate(share or [np.zeros(0)]), len(contexts))
    kept = np.sort(contexts[np.lexsort((contexts, -weight))[:max_contexts]])
    pairs = np.unique(contexts % (c * c))
    row = np.zeros((c, c, c), np.int32)
    row[:, :, :] = 1 + np.arange(c)  # row 0: no context; rows 1..c: one symbol
    row.reshape(-1, c * c)[:, pairs] = 1 + c + np.arange(len(pairs))
    row.ravel()[kept] = 1 + c + len(pairs) + np.arange(len(kept))
    bits = np.zeros((1 + c + len(pairs) + len(kept), c, len(languages)), np.float32)
    flat = np.full(c, 1 / 256)
    flat[0] = (257 - c) / 256
    for j, lang in enumerate(languages):
        key, n = grams[lang]
        context, follower = key // c, key % c

        def counts(ids: np.ndarray, count: int, keep: np.ndarray) -> np.ndarray:
            return np.bincount(ids[keep] * c + follower[keep], n[keep], count * c).reshape(count, c)

        every = np.ones(len(key), bool)
        p0 = _blend(counts(np.zeros(len(key), np.int64), 1, every), flat[None, :])
        p1 = _blend(counts(context % c, c, every), p0)
        p2 = _blend(counts(np.searchsorted(pairs, context % (c * c)), len(pairs), every), p1[pairs % c])
        at = np.searchsorted(kept, context)
        found = at < len(kept)
        found[found] = kept[at[found]] == context[found]
        p3 = _blend(counts(at, len(kept), found), p2[np.searchsorted(pairs, kept % (c * c))])
        bits[:, :, j] = -np.log2(np.maximum(np.concatenate((p0, p1, p2, p3)), 1e-300))
    bits[:, 0, :] += np.log2(max(1, 257 - c))  # which of the bytes never seen it is
    return PpmModel(languages, symbol, row.ravel(), bits.reshape(bits.shape[0] * c, len(languages)), c)


def training_rows(docs: DataFrame, id_col: str, text_col: str, lang_col: str, per_language: int, max_bytes: int) -> list[tuple[str, str]]:
    """A bounded, repeatable sample: about ``per_language`` rows of each
    language in the learning share, none over ``max_bytes`` bytes of text but
    the shortest of a language that has no shorter one.  Rows repeated count once."""
    known = docs.filter(~held_out(id_col) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    size = F.octet_length("text")
    counts = known.groupBy("lang").agg(F.sum((size <= max_bytes).cast("int")).alias("n"), F.min(size).alias("least")).collect()
    if not counts:
        return []
    rate = F.create_map(*[x for lang, n, _ in counts for x in (F.lit(lang), F.lit(min(1.0, per_language / max(n, 1))))])
    rows = known.filter((size <= max_bytes) & (hash_share(F.xxhash64("id", "text")) < rate[F.col("lang")])).distinct()
    long = {lang: least for lang, n, least in counts if not n}
    if long:
        own = F.create_map(*[x for lang, least in long.items() for x in (F.lit(lang), F.lit(least))])
        rows = rows.unionByName(known.filter(size == own[F.col("lang")]).groupBy("lang").agg(F.min(F.struct("id", "text")).alias("r")).select("r.id", "r.text", "lang"))
    return [(r[1], r[2]) for r in sorted(rows.collect(), key=lambda r: (str(r[0]), r[1]))]


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = 600, max_bytes: int = 1 << 16) -> PpmModel:
    """Learns from rows outside the held-out third whose language is not null."""
    model = fit(training_rows(docs, id_col, text_col, lang_col, per_language, max_bytes))
    release()
    return model


def identified(docs: DataFrame, model: PpmModel, text_col: str = "text") -> Column:
    """struct(lang, score) of the text.  ``und`` with score 0 for a null text,
    one without a letter, and any text if the model knows no language."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("lang string, score double")
    def of(texts: pd.Series) -> pd.DataFrame:
        m = shared.value
        if not m.languages:
            return pd.DataFrame({"lang": [UNKNOWN] * len(texts), "score": np.zeros(len(texts))})
        lang, score = m.predict([t if isinstance(t, str) else None for t in texts])
        release()
        return pd.DataFrame({"lang": lang, "score": score})

    lettered = F.coalesce(F.col(text_col).rlike(r"\p{L}"), F.lit(False))
    none = F.struct(F.lit(UNKNOWN).alias("lang"), F.lit(0.0).alias("score"))
    return F.when(lettered, of(F.col(text_col))).otherwise(none)


def identify(docs: DataFrame, model: PpmModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, lang_pred, score) per row; repeated rows come out each."""
    got = docs.select(F.col(id_col), identified(docs, model, text_col).alias("got"))
    return got.select(id_col, F.col("got.lang").alias("lang_pred"), F.col("got.score").alias("score"))


def accepted(docs: DataFrame, model: PpmModel, text_col: str = "text", min_score: float = 0.5) -> DataFrame:
    """The rows whose language is known with at least ``min_score``.  Null
    texts and those without a letter go; repeated rows stay or go each; an
    empty table stays empty; other columns may have any name."""
    got = identified(docs, model, text_col)
    return docs.filter((got.getField("lang") != UNKNOWN) & (got.getField("score") >= min_score))
