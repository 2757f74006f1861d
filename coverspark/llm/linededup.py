"""Lines that many documents share, dropped from all of them.

DataFrame functions only.  Lines are keyed by two 64-bit hashes of their
normalised form, so the shuffles move keys and positions; whole texts move
once, to meet the positions that they lose.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.joins import join_counted
from .common import row_keys, written

# fixed values: the white space stripped from lines, and the letters that are lower-cased
_BLANK = " \t\n\x0b\x0c\r"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def line_key(line: Column) -> Column:
    """The line without outer white space, A-Z lower-cased."""
    bare = F.btrim(line, F.lit(_BLANK))
    return F.when(F.octet_length(bare) == F.length(bare), F.lower(bare)).otherwise(F.translate(bare, _UPPER, _LOWER))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def shared_lines(docs: DataFrame, id_col: str, text_col: str, min_docs: int, min_chars: int) -> tuple[DataFrame, DataFrame]:
    """(every keyed line's row keys, place and hashes; the hashes over the
    threshold with the number of lines that have them).

    A document is an id; rows without an id are documents by their text.
    """
    k1, k2 = row_keys(id_col, text_col)
    keyed = F.transform(_lines(F.col(text_col)), line_key)
    hashed = F.transform(keyed, lambda k: F.when(F.length(k) >= min_chars, F.struct(F.xxhash64(k).alias("h1"), F.xxhash64(F.lit(1), k).alias("h2"))))
    doc = F.when(F.col(id_col).isNull(), k1).otherwise(F.xxhash64(F.lit(3), F.col(id_col).cast("string")))
    rows = docs.select(k1.alias("k1"), k2.alias("k2"), doc.alias("doc"), F.posexplode(hashed).alias("place", "h"))
    lines = written(rows.filter("h IS NOT NULL").select("k1", "k2", "doc", "place", "h.h1", "h.h2"), "lines")
    counts = lines.groupBy("doc", "h1", "h2").agg(F.count("*").alias("lines")).groupBy("h1", "h2").agg(F.count("*").alias("docs"), F.sum("lines").alias("lines"))
    return lines, written(counts.filter(F.col("docs") >= min_docs).select("h1", "h2", "lines"), "shared-lines")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_docs: int = 10, min_chars: int = 1, keep: list[str] | None = None) -> DataFrame:
    """Columns ``keep`` (by default the id) with n_lines, n_dropped and kept_text.

    Lines whose key has at least ``min_chars`` code points and stands in at
    least ``min_docs`` documents go, everywhere; the others stay in order,
    joined by newlines.  A null or empty text is one empty line; a text that
    loses all its lines becomes empty.  Rows repeated come out repeated and
    count as one document.  Columns of ``docs`` may have any name: temporary
    columns are joined under a struct.
    """
    lines, hot = shared_lines(docs, id_col, text_col, min_docs, min_chars)
    lost = join_counted(lines.select("k1", "k2", "place", "h1", "h2"), hot, ["h1", "h2"], "lines").groupBy("k1", "k2").agg(F.collect_set("place").alias("lost"))
    k1, k2 = row_keys(id_col, text_col)
    rows = docs.select(k1.alias("k1"), k2.alias("k2"), F.struct(*[F.col(f"`{c}`") for c in (keep or [id_col])]).alias("row"), F.col(text_col).alias("text"))
    both = rows.join(lost, ["k1", "k2"], "left")
    split = _lines(F.col("text"))
    stay = F.array_except(F.sequence(F.lit(0), F.size(split) - 1), F.col("lost"))
    text = F.when(F.col("lost").isNull(), F.coalesce("text", F.lit(""))).otherwise(F.array_join(F.transform(stay, lambda i: F.get(split, i)), "\n"))
    out = both.select("row", F.size(split).cast("long").alias("n_lines"), F.coalesce(F.size("lost"), F.lit(0)).cast("long").alias("n_dropped"), text.alias("kept_text"))
    return out.select(*[F.col("row").getField(c).alias(c) for c in (keep or [id_col])], *["n_lines", "n_dropped", "kept_text"])


def without_shared_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_docs: int = 10, min_chars: int = 1) -> DataFrame:
    """``docs`` with the kept text in place of the text; a null text stays null."""
    old = docs.columns
    got = dedup_lines(docs, id_col, text_col, min_docs, min_chars, keep=old)
    n = len(old)
    got = got.toDF(*[f"c{k}" for k in range(n)], "n_lines", "n_dropped", "kept_text")
    kept = {c: f"c{k}" for k, c in enumerate(old)}
    return got.select(*[(F.when(F.col(kept[c]).isNotNull(), F.col("kept_text")) if c == text_col else F.col(kept[c])).alias(c) for c in old])
