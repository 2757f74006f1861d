"""Token ids of documents in ORC files.

Texts are range-sorted by document id, tokenised and written as ORC: integer
run-length encoding of the ids, row indexes and Bloom filters on the document
id.  Readers split files by stripe and skip stripes and row groups by the
metadata of the id.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .textkernels import arrow_chunks, releasing, slices, text_bytes, wide_characters
from .wordcache import Runs

SCHEMA = "doc_id long, place long, n_tokens int, ids array<int>"
_ENCODERS: dict[str, "ByteBpe"] = {}
_LETTER, _NUMBER, _OTHER, _BLANK, _UNKNOWN = range(5)
_KINDS = ((_LETTER, regex.compile(r"\p{L}")), (_NUMBER, regex.compile(r"\p{N}")), (_BLANK, regex.compile(r"\s")))


def _kind(character: str) -> int:
    return next((k for k, what in _KINDS if what.match(character)), _OTHER)


class ByteBpe:
    """Byte-level BPE of the tokenizers library, each distinct piece asked once.

    Pieces are runs of letters, of numbers, of other signs and of white space;
    a space goes with the run behind it, and contractions stand alone.  They
    are cut for a whole batch at once by the kinds of its characters.  A text
    that holds the string of an added token goes to the library as a whole.
    """

    def __init__(self, path: str, pieces: int = 400_000):
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.whole.get_added_tokens_decoder().values()]
        self.model = self.whole.model
        signs = [*range(33, 127), *range(161, 173), *range(174, 256)]
        rest = [b for b in range(256) if b not in set(signs)]
        self.byte = {b: chr(b) for b in signs} | {b: chr(256 + k) for k, b in enumerate(rest)}
        self.space = self.byte[32]
        self.runs = Runs(self._piece, pieces)
        self.kind = np.full(0x110000, _UNKNOWN, np.uint8)  # of each code point, as far as met
        self.kind[:128] = [_kind(chr(c)) for c in range(128)]

    def _piece(self, piece: str) -> list[int]:
        if piece.isascii() and piece.isprintable():
            spelled = piece.replace(" ", self.space)
        else:
            spelled = piece.encode().decode("latin-1").translate(self.byte)
        return [t.id for t in self.model.tokenize(spelled)]

    def _kinds(self, buf: np.ndarray) -> np.ndarray:
        """The kind of the character that each byte belongs to."""
        kind = self.kind[buf]
        at, point, size = wide_characters(buf)
        if len(at):
            for c in np.unique(point[self.kind[point] == _UNKNOWN]).tolist():
                self.kind[c] = _kind(chr(c))
            own = self.kind[point]
            for k in range(4):
                kind[at[size > k] + k] = own[size > k]
        return kind

    def cuts(self, buf: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        """Where the pieces of texts begin, and the end of the last."""
        n = len(buf)
        text = np.zeros(n + 3, bool)
        text[bounds] = True
        text[n:] = True
        start = text[: n + 1].copy()
        if not n:
            return np.flatnonzero(start)
        kind = self._kinds(buf)
        start[1:n] |= kind[1:] != kind[:-1]
        blank = kind == _BLANK
        behind = np.flatnonzero(blank[:-1] & ~blank[1:]) + 1
        behind = behind[~text[behind]]  # what follows white space inside a text
        space = buf[behind - 1] == 32
        start[behind[space]] = False
        last = behind - 1
        for _ in range(3):
            last = np.where((buf[last] & 0xC0) == 0x80, last - 1, last)
        start[last] = True
        pad = np.concatenate((buf, np.zeros(2, np.uint8))).astype(np.int64)
        quote = np.flatnonzero((buf == 39) & start[:n] & ~text[1 : n + 1])
        # fixed values: the contractions that stand alone
        one = quote[np.isin(pad[quote + 1], [ord(c) for c in "stmd"])]
        two = quote[~text[quote + 2] & np.isin(pad[quote + 1] << 8 | pad[quote + 2], [ord(a) << 8 | ord(b) for a, b in ("re", "ve", "ll")])]
        for q, size in ((one, 2), (two, 3)):
            start[q + 1] = False
            start[q + size] = True
        return np.flatnonzero(start)

    def batch(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in a row, ids per text); a null text has none."""
        buf, bounds = text_bytes(texts)
        at = self.cuts(buf, bounds)
        ids, size = self.runs.spelled(slices(buf, at))
        stop = np.concatenate(([0], np.cumsum(size)))[np.searchsorted(at, bounds)]
        raw = buf.tobytes()
        if any(t in raw for t in self.added):
            own = [ids[a:z] for a, z in zip(stop[:-1], stop[1:])]
            for k, (a, z) in enumerate(zip(bounds[:-1], bounds[1:])):
                if any(t in raw[a:z] for t in self.added):
                    own[k] = np.array(self.whole.encode(raw[a:z].decode("utf-8"), add_special_tokens=False).ids, np.uint32)
            return np.concatenate(own), np.array([len(x) for x in own], np.int64)
        return ids, np.diff(stop)


def encoder(path: str) -> ByteBpe:
    if path not in _ENCODERS:
        _ENCODERS[path] = ByteBpe(path)
    return _ENCODERS[path]


def write_ids(docs: DataFrame, out: str, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", end_id: int | None = 2) -> None:
    """Writes (doc_id, place, n_tokens, ids) to ORC files in ascending doc_id order.

    ``place`` numbers the rows of a file.  Files are ordered by their part number.  A null text is empty; rows of one
    id are ordered by a hash of their text, so that they may fill several files; rows without an id come first.
    """

    @releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(tokenizer_path)
        place = 0
        for b in batches:
            texts = b.column("text")
            for a, z in arrow_chunks(texts):
                ids, n = e.batch(texts.slice(a, z - a))
                if end_id is not None:
                    ids, n = np.insert(ids, np.cumsum(n), end_id), n + 1
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))), pa.int32()), pa.array(ids.view(np.int32)))
                at = pa.array(np.arange(place, place + z - a))
                yield pa.RecordBatch.from_arrays([b.column("doc_id").slice(a, z - a), at, pa.array(n, pa.int32()), lists], names=["doc_id", "place", "n_tokens", "ids"])
                place += z - a

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    tie = F.xxhash64("text")
    ranged = rows.withColumn("tie", tie).repartitionByRange("doc_id", "tie").sortWithinPartitions("doc_id", "tie", "text").drop("tie")
    options = {"orc.bloom.filter.columns": "doc_id", "orc.bloom.filter.fpp": "0.01", "orc.create.index": "true", "orc.row.index.stride": "2000", "orc.stripe.size": str(16 << 20), "compression": "zstd"}
    ranged.mapInArrow(run, SCHEMA).write.options(**options).orc(out)


def read_ids(spark: SparkSession, path: str, where: Column | None = None) -> DataFrame:
    """(doc_id, place, n_tokens, ids); a condition on doc_id skips stripes by their metadata."""
    rows = spark.read.schema(SCHEMA).orc(path)
    return rows if where is None else rows.filter(where)


def ledger(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of the files, in their order; a row
    for each row written, repeated ids and null ids as they are, none of an empty table."""

    @releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column("ids")
            flat = np.asarray(lists.flatten(), "<u4")
            n = b.column("n_tokens").to_numpy()
            stop = np.cumsum(n)
            crc = [zlib.crc32(flat[s:e].tobytes()) for s, e in zip(stop - n, stop)]
            yield pa.RecordBatch.from_arrays([b.column("part"), b.column("place"), b.column("doc_id"), b.column("n_tokens").cast(pa.int64()), pa.array(crc, pa.int64())], names=["part", "place", "doc_id", "n_tokens", "ids_crc32"])

    part = F.regexp_extract(F.col("_metadata.file_name"), r"^part-(\d+)", 1).cast("int")
    files = read_ids(spark, path).select(part.alias("part"), "place", "doc_id", "n_tokens", "ids")
    rows = files.mapInArrow(run, "part int, place long, doc_id long, n_tokens long, ids_crc32 long")
    sums = files.groupBy("part").agg(F.sum("n_tokens").alias("words"))
    before = sums.select("part", F.coalesce(F.sum("words").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))  # a row a file
    inside = Window.partitionBy("part").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    return rows.join(before, "part").select("doc_id", (F.col("base") + F.coalesce(F.sum("n_tokens").over(inside), F.lit(0))).alias("start"), "n_tokens", "ids_crc32")
