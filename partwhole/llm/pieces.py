"""SentencePiece encoding by streaming Viterbi, and decoding.

A text is segmented into the pieces whose scores add up highest. Only the last
``longest`` positions can still start a piece, so the backpointers of those
positions are all that matters for the rest of the text: once they lead to one
common boundary, the ids before it are final and leave memory. Pieces never hold
a word mark after another character, so every word start is such a boundary,
and equal words are segmented once for each worker.

Characters without a piece become byte pieces. A literal word mark (U+2581) in a
text does too, and decoding tells it from a space: decoding gives back every text.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import id_text
from .tokens import Memo

MARK = "▁"
UNKNOWN = 10.0  # penalty of an unknown character under the lowest score
NEVER = float("-inf")  # score of a position not reached
STEP = 64  # positions between two looks for a common boundary


class Vocabulary:
    """Pieces and scores of one model file, read through the sentencepiece library."""

    _loaded: dict[str, Vocabulary] = {}

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        self.bytes_of: list[bytes] = [b""] * sp.vocab_size()
        self.byte_id, self.trie, scores = [0] * 256, {}, []
        for i in range(sp.vocab_size()):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.byte_id[int(piece[3:5], 16)] = i
                self.bytes_of[i] = bytes([int(piece[3:5], 16)])
            elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)):
                scores.append(sp.get_score(i))
                self.bytes_of[i] = piece.replace(MARK, " ").encode()
                self.trie[piece] = (scores[-1], i)
                for k in range(1, len(piece)):
                    self.trie.setdefault(piece[:k], None)
        self.tree: dict[str, tuple] = {}  # by character: what may follow, score and id (None where no piece ends)
        for piece in sorted(self.trie):
            below = self.tree
            for c in piece[:-1]:
                below = below[c][0]
            below[piece[-1]] = ({}, *(self.trie[piece] or (None, None)))
        self.longest = max(map(len, self.trie), default=1)
        self.least = min(scores, default=0.0) - UNKNOWN
        #: Does no piece hold a mark after another character?
        self.cuts = not any(re.search(f"[^{MARK}]{MARK}", p) for p in self.trie)
        self.known = Memo(lambda word: array("I", self.segment(MARK + word)).tobytes())

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        if path not in cls._loaded:
            cls._loaded[path] = cls(path)
        return cls._loaded[path]

    def bytes_for(self, c: str) -> list[int]:
        return [self.byte_id[b] for b in c.encode("utf-8", "surrogatepass")]

    def segment(self, text: str) -> list[int]:
        """Ids of a text whose spaces are marks already."""
        return list(self.stream(text))

    def stream(self, text: str, step: int = STEP) -> Iterator[int]:
        """Ids in order, each as soon as it is final. Held are ``step`` positions since the last look, those before them that are not final yet, and ``longest`` ahead."""
        tree, longest, least, n = self.tree, self.longest, self.least, len(text)
        base, best, back, ids = 0, [0.0], [0], [-1]  # of position base + k: score, length of the last piece, its id
        for start in range(0, n, step):
            stop = min(start + step, n)
            room = min(stop - 1 + longest, n) - base + 1 - len(best)
            best += [NEVER] * room
            back += [0] * room
            ids += [-1] * room
            for i in range(start, stop):
                k = to = i - base
                here, below = best[k], tree
                for c in text[i : i + longest]:
                    to += 1
                    node = below.get(c)
                    if node is None:
                        break
                    below, gain, piece = node
                    if gain is not None and here + gain > best[to]:
                        best[to], back[to], ids[to] = here + gain, to - k, piece
                if here + least > best[k + 1]:  # no piece of this character: it is spelled out
                    best[k + 1], back[k + 1], ids[k + 1] = here + least, 1, -1
            if stop < n and (common := self._common(back, stop - base)):
                yield from self._ids(text, base, back, ids, common)
                base, shift = base + common, best[common]
                best, back, ids = [b - shift for b in best[common:]], [0, *back[common + 1 :]], ids[common:]
        yield from self._ids(text, base, back, ids, n - base)

    @staticmethod
    def _common(back: list[int], done: int) -> int:
        """The last boundary up to ``done`` through which every surviving path leads; every path ends in a position from ``done`` on that has a pointer."""
        heads = {p for p in range(done, len(back)) if back[p]}
        while len(heads) > 1 or max(heads) > done:
            p = max(heads)
            heads.remove(p)
            heads.add(p - back[p])
        return heads.pop()

    def _ids(self, text: str, base: int, back: list[int], ids: list[int], end: int) -> list[int]:
        path = []
        while end > 0:
            start = end - back[end]
            path.append((start, ids[end]))
            end = start
        out = []
        for start, piece in reversed(path):
            out += [piece] if piece >= 0 else self.bytes_for(text[base + start])
        return out

    def encode(self, text: str | None) -> np.ndarray:
        """Ids of a text; none for an empty or null one. A text gets one space in front."""
        if not text:
            return np.empty(0, np.uint32)
        if MARK in text:  # literal marks are spelled out, what lies between is segmented
            parts = [self.segment(p.replace(" ", MARK)) for p in (" " + text).split(MARK)]
            spelled = self.bytes_for(MARK)
            return np.array([i for k, p in enumerate(parts) for i in (spelled if k else []) + p], np.uint32)
        if not self.cuts or "  " in text or text[0] == " " or text[-1] == " ":
            words = re.findall(" +[^ ]*", " " + text) if self.cuts else [" " + text]
            return np.array([i for w in words for i in self.segment(w.replace(" ", MARK))], np.uint32)
        return np.frombuffer(b"".join(map(self.known.__getitem__, text.split(" "))), np.uint32)

    def decode(self, ids: np.ndarray) -> str:
        raw = b"".join(map(self.bytes_of.__getitem__, ids.tolist()))
        return raw[raw[:1] == b" " :].decode("utf-8", "replace")


def encoded(docs: DataFrame, model: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_tokens, ids_crc32, n_chars, exact`` per input row.

    ``ids_crc32`` is over the ids as little-endian unsigned 32-bit integers, ``n_chars``
    counts the decoded text, ``exact`` says that it equals the text. Null and empty
    texts have no ids and decode to the empty text; null ids stay null; repeated rows
    each return a row.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = Vocabulary.load(model)
        for b in batches:
            rows = []
            for text in b.column(1).to_pylist():
                ids = v.encode(text)
                back = v.decode(ids)
                rows.append((len(ids), zlib.crc32(ids.astype("<u4").tobytes()), len(back), back == (text or "")))
            n, crc, chars, exact = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(crc, pa.int64()), pa.array(chars, pa.int64()), pa.array(exact, pa.bool_())], names=["doc_id", "n_tokens", "ids_crc32", "n_chars", "exact"])

    return id_text(docs, id_col, text_col).mapInArrow(run, "doc_id long, n_tokens long, ids_crc32 long, n_chars long, exact boolean")


def with_ids(docs: DataFrame, model: str, text_col: str = "text", out: str = "token_ids") -> DataFrame:
    """``docs`` with the ids of its texts in an array column, in place of one of that name; null texts get an empty array."""

    docs = docs.drop(*[c for c in docs.columns if c.lower() == out.lower()])
    at, schema = docs.columns.index(text_col), f"{out} array<int>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = Vocabulary.load(model)
        for b in batches:
            for i in range(0, len(b), 128):  # few documents at once: ids take more room than texts
                part = b.slice(i, 128)
                ids = [v.encode(t) for t in part.column(at).to_pylist()]
                ends = np.cumsum([0, *map(len, ids)]).astype(np.int32)
                held = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(ids).astype(np.int32)))
                yield pa.RecordBatch.from_arrays([*part.columns, held], names=[*part.schema.names, out])

    return docs.withColumn(text_col, F.col(text_col).cast("string")).mapInArrow(run, StructType([*docs.schema.fields, *StructType.fromDDL(schema).fields]))


def with_texts(ids: DataFrame, model: str, ids_col: str = "token_ids", out: str = "text") -> DataFrame:
    """The texts of an array column of ids; null arrays give null."""

    @F.pandas_udf("string")
    def texts(arrays):
        v = Vocabulary.load(model)
        return arrays.map(lambda a: None if a is None else v.decode(np.asarray(a)))

    return ids.withColumn(out, texts(F.col(ids_col)))
