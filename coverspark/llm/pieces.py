"""SentencePiece encoding and decoding for merge-type vocabularies.

A text is a row of symbols, one per character.  All adjacent pairs whose join
is a piece stand on an agenda ordered by score, then by place; the best pair
is merged and its new neighbours join the agenda, until none is left.  Symbols
that are no piece fall back to their bytes.

Two neighbouring characters that stand together in no piece can never merge
across, so texts are cut there, a whole batch at once, and the agenda runs
once per distinct part.  Every part new to a process is held against the
sentencepiece library, and so is one whole text of each chunk of a batch.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator
from itertools import chain
from operator import add

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textkernels import arrow_chunks, releasing, slices, text_bytes, wide_characters
from .wordcache import Runs

MARK = "▁"
_MODELS: dict[str, "MergePieces"] = {}
_PLACE = 40  # bits of an agenda entry that hold the place
_PLACES = (1 << _PLACE) - 1


class MergePieces:
    """Encoder and decoder of one vocabulary file.

    Made for models that merge by score, keep white space as it is, escape it
    by a mark, put a mark before the text and fall back to bytes; others are refused.
    """

    def __init__(self, path: str, parts: int = 400_000, check: bool = True):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as proto

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        model = proto.ModelProto()
        model.ParseFromString(self.library.serialized_model_proto())
        norm, kinds = model.normalizer_spec, proto.ModelProto.SentencePiece
        wrong = model.trainer_spec.model_type != proto.TrainerSpec.BPE or norm.precompiled_charsmap or norm.remove_extra_whitespaces
        if wrong or not (norm.add_dummy_prefix and norm.escape_whitespaces and model.trainer_spec.byte_fallback) or any(p.type in (kinds.USER_DEFINED, kinds.UNUSED) for p in model.pieces):
            raise ValueError("not a plain merge-type vocabulary with byte fallback")
        self.piece = {p.piece: k for k, p in enumerate(model.pieces) if p.type == kinds.NORMAL}
        score = {p.piece: p.score for p in model.pieces if p.type == kinds.NORMAL}
        order = {s: k for k, s in enumerate(sorted({*score.values()}, reverse=True))}
        self.rank = {p: order[s] for p, s in score.items()}  # the best score first
        self.byte = {int(p.piece[1:-1], 16): k for k, p in enumerate(model.pieces) if p.type == kinds.BYTE}
        self.back = [p.piece for p in model.pieces]
        self.byte_of = {k: b for b, k in self.byte.items()}
        self.silent = {k for k, p in enumerate(model.pieces) if p.type == kinds.CONTROL}
        self.unknown = next(k for k, p in enumerate(model.pieces) if p.type == kinds.UNKNOWN)
        self.end = self.library.eos_id()
        self.decimal = pa.array([str(k) for k in range(len(self.back))])
        spelled = [bytes([self.byte_of[k]]) if k in self.byte_of else " ⁇ ".encode() if k == self.unknown else b"" if k in self.silent else p.replace(MARK, " ").encode() for k, p in enumerate(self.back)]
        self.spelled = pa.array(spelled, pa.binary())
        self.marked = np.array([k not in self.byte_of and k not in self.silent and p.startswith(MARK) for k, p in enumerate(self.back)])
        # characters of longer pieces are numbered from 1, a space standing for the mark
        pairs = {p[k : k + 2].replace(MARK, " ") for p in self.piece for k in range(len(p) - 1)}
        signs = sorted({c for two in pairs for c in two})
        number = {c: k for k, c in enumerate(signs, 1)}
        self.sign = np.zeros(0x110000, np.int32)
        self.sign[[ord(c) for c in signs]] = np.arange(1, len(signs) + 1)
        self.joined = np.zeros((len(signs) + 1, len(signs) + 1), bool)
        self.joined[[number[a] for a, _ in pairs], [number[b] for _, b in pairs]] = True
        # a character of no piece, which nothing merges with, to carry parts past the library's mark before the text
        self.carrier = next(c for c in map(chr, range(0xE000, 0xF900)) if c not in self.piece and not self.sign[ord(c)])
        self.check = check
        self.runs = Runs(self._part, parts)
        self.seen: list[tuple[str, list[int]]] = []

    def merge(self, text: str) -> list[str]:
        """The agenda over one part; returns its symbols.  An entry is the rank
        of a pair's score and its place in one number; it is out of date if
        the symbols now at that place are no pair of this rank."""
        symbol: list[str | None] = list(text)
        n = len(symbol)
        rank = self.rank.get
        agenda = [r << _PLACE | k for k, two in enumerate(map(add, symbol, symbol[1:])) if (r := rank(two)) is not None]
        heapq.heapify(agenda)
        before, after = list(range(-1, n - 1)), [*range(1, n), -1]
        while agenda:
            entry = heapq.heappop(agenda)
            i = entry & _PLACES
            j = after[i]
            if j < 0 or (a := symbol[i]) is None or rank(both := a + symbol[j]) != entry >> _PLACE:
                continue
            symbol[i], symbol[j] = both, None
            k = after[i] = after[j]
            if k >= 0:
                before[k] = i
                if (r := rank(both + symbol[k])) is not None:
                    heapq.heappush(agenda, r << _PLACE | i)
            h = before[i]
            if h >= 0 and (r := rank(symbol[h] + both)) is not None:
                heapq.heappush(agenda, r << _PLACE | h)
        return [s for s in symbol if s is not None]

    def _part(self, part: str) -> list[int]:
        """Ids of a part in which spaces stand for marks."""
        out: list[int] = []
        for s in self.merge(part.replace(" ", MARK)):
            k = self.piece.get(s)
            out += [k] if k is not None else [self.byte[b] for b in s.encode("utf-8", "surrogatepass")]
        if self.check:
            self.seen.append((part, out))
        return out

    def batch(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in a row, ids per text) without end ids; a null or empty text has none."""
        texts = texts.fill_null("")
        marked = pc.replace_substring(pc.binary_join_element_wise(pa.scalar(" ", texts.type), texts, pa.scalar("", texts.type)), MARK, " ")
        buf, bounds = text_bytes(pc.if_else(pc.equal(pc.binary_length(texts), 0), pa.scalar("", texts.type), marked))
        if not len(buf):
            return np.zeros(0, np.uint32), np.zeros(len(texts), np.int64)
        place = np.flatnonzero((buf & 0xC0) != 0x80)
        sign = self.sign[buf[place]]
        at, point, _ = wide_characters(buf)
        sign[np.searchsorted(place, at)] = self.sign[point]
        cut = np.ones(len(place), bool)
        cut[1:] = ~self.joined[sign[:-1], sign[1:]]
        cut[np.searchsorted(place, bounds[:-1][np.diff(bounds) > 0])] = True
        at = np.append(place[cut], len(buf))
        ids, size = self.runs.spelled(slices(buf, at))
        stop = np.concatenate(([0], np.cumsum(size)))[np.searchsorted(at, bounds)]
        if self.check:
            self._verify(texts, ids, stop)
        return ids, np.diff(stop)

    def _verify(self, texts: pa.Array, ids: np.ndarray, stop: np.ndarray) -> None:
        """Holds the parts new since the last call, and the first text of the
        chunk that has any, against the library, ids and decoded text both."""
        seen, self.seen = self.seen, []
        prefix = [*self._of(MARK), *self._of(self.carrier)]
        asked, ours = [self.carrier + p for p, _ in seen], [[*prefix, *run] for _, run in seen]
        first = np.flatnonzero(np.diff(stop))[:1]
        asked += [texts[k].as_py() for k in first.tolist()]
        ours += [ids[stop[k] : stop[k + 1]].tolist() for k in first.tolist()]
        size = np.array([len(run) for run in ours], np.int64)
        mine = self.decoded(np.fromiter(chain.from_iterable(ours), np.uint32, int(size.sum())), size).to_pylist()
        for text, got, theirs, read, back in zip(asked, ours, self.library.encode(asked, num_threads=1), mine, self.library.decode(ours, num_threads=1)):
            if got != theirs or read != back:
                raise AssertionError(f"differs from the library: {text[:200]!r}")

    def _of(self, symbol: str) -> list[int]:
        k = self.piece.get(symbol)
        return [k] if k is not None else [self.byte[b] for b in symbol.encode("utf-8")]

    def decoded(self, ids: np.ndarray, size: np.ndarray) -> pa.Array:
        """The texts of rows of ids, ``size`` ids each: the bytes of the pieces,
        marks as spaces, without the mark before the text.  Pieces are whole
        characters, so the bytes of a row are UTF-8 if all its runs of byte
        pieces are; other rows, and those that hold a control piece, are read id by id."""
        stop = np.concatenate(([0], np.cumsum(size)))
        rows = pa.LargeListArray.from_arrays(pa.array(stop, pa.int64()), self.spelled.take(pa.array(ids)))
        raw = pc.binary_join(rows, b"")
        some, lead = size > 0, np.zeros(len(size), bool)
        lead[some] = self.marked[ids[stop[:-1][some]]]
        raw = pc.if_else(pa.array(lead), pc.binary_replace_slice(raw, 0, 1, b""), raw)
        odd = np.zeros(len(size), bool)
        odd[np.searchsorted(stop, np.flatnonzero(np.isin(ids, [*self.silent])), side="right") - 1] = True
        try:
            texts = raw.cast(pa.string())
        except pa.ArrowInvalid:
            odd |= np.array([not _is_utf8(t.as_py()) for t in raw])
            texts = pc.if_else(pa.array(odd), pa.scalar(b""), raw).cast(pa.string())
        if odd.any():
            one = [self.decode(ids[stop[k] : stop[k + 1]].tolist()) for k in np.flatnonzero(odd)]
            texts = pc.replace_with_mask(texts, pa.array(odd), pa.array(one, pa.string()))
        return texts

    def encode(self, text: str) -> list[int]:
        """All ids of a text, the end id last."""
        return [*self.batch(pa.array([text], pa.string()))[0].tolist(), self.end]

    def decode(self, ids: list[int]) -> str:
        """As the library, id by id: runs of byte pieces are read as UTF-8,
        control pieces end a run, and the mark before the text is no part of it."""
        out: list[str] = []
        run = bytearray()
        for k in [*ids, None]:
            if k is not None and k in self.byte_of:
                run.append(self.byte_of[k])
                continue
            if run:
                out.append(_utf8(bytes(run)))
                run.clear()
            if k is not None and k not in self.silent:
                out.append(" ⁇ " if k == self.unknown else self.back[k].replace(MARK, " "))
        got = "".join(out)
        first = next((k for k in ids if k not in self.silent), None)
        return got[1:] if first is not None and self.marked[first] else got


def _is_utf8(raw: bytes) -> bool:
    try:
        raw.decode("utf-8")
    except UnicodeDecodeError:
        return False
    return True


def _utf8(raw: bytes) -> str:
    """UTF-8 with each byte that belongs to no character replaced."""
    try:
        return raw.decode("utf-8")
    except UnicodeDecodeError:
        pass
    out, k = [], 0
    while k < len(raw):
        for n in (1, 2, 3, 4):
            try:
                out.append(raw[k : k + n].decode("utf-8"))
                k += n
                break
            except UnicodeDecodeError:
                continue
        else:
            out.append("�")
            k += 1
    return "".join(out)


def model(path: str) -> MergePieces:
    if path not in _MODELS:
        _MODELS[path] = MergePieces(path)
    return _MODELS[path]


def encode(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>) per row, the end id last; a null text has only that."""

    @releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(model_path)
        for b in batches:
            for a, z in arrow_chunks(b.column("text")):
                ids, n = m.batch(b.column("text").slice(a, z - a))
                ids, n = np.insert(ids, np.cumsum(n), m.end), n + 1
                rows = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))), pa.int32()), pa.array(ids.view(np.int32)))
                yield pa.RecordBatch.from_arrays([b.column("id").slice(a, z - a), rows], names=["id", "ids"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, ids array<int>").withColumnRenamed("id", id_col)


def decode(encoded: DataFrame, model_path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id, text) of rows of ids; null is decoded as no ids."""

    @releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(model_path)
        for b in batches:
            lists = b.column("ids")
            size = pc.fill_null(pc.list_value_length(lists), 0).to_numpy().astype(np.int64)
            texts = m.decoded(lists.flatten().to_numpy().astype(np.uint32), size)
            yield pa.RecordBatch.from_arrays([b.column("id"), texts], names=["id", "text"])

    rows = encoded.select(F.col(id_col).cast("long").alias("id"), F.filter(ids_col, lambda k: k.isNotNull()).cast("array<int>").alias("ids"))
    return rows.mapInArrow(run, "id long, text string").withColumnRenamed("id", id_col)


def digests(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256) per row: whole texts encoded,
    and the ids decoded again.  A null or empty text has the end id only;
    repeated rows come out each."""

    @releasing
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model(model_path)
        end = str(m.end).encode()
        for b in batches:
            for a, z in arrow_chunks(b.column("text")):
                ids, n = m.batch(b.column("text").slice(a, z - a))
                rows = pa.LargeListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))), pa.int64()), m.decimal.take(pa.array(ids)))
                shown, back = pc.binary_join(rows, " ").cast(pa.binary()), m.decoded(ids, n).cast(pa.binary())
                one = [hashlib.sha256(t.as_py() + b" " + end if k else end).hexdigest() for t, k in zip(shown, n.tolist())]
                two = [hashlib.sha256(t.as_py()).hexdigest() for t in back]
                yield pa.RecordBatch.from_arrays([b.column("id").slice(a, z - a), pa.array(n + 1, pa.int64()), pa.array(one, pa.string()), pa.array(two, pa.string())], names=["id", "n_tokens", "ids_sha256", "decoded_sha256"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, n_tokens long, ids_sha256 string, decoded_sha256 string").withColumnRenamed("id", id_col)
