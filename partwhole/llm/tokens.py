"""Token-id output: fixed-width bit packing with block offsets.

One shard image is a self-contained byte string::

    magic "PWTK" | version u16 | bits u16 | block u32 | documents u64 | ids u64
    offset of every block and the end, u64 each
    per document: id i64 (null: the smallest i64), first id u64
    packed blocks, little-endian bit order, each padded to whole bytes

Every id takes the fewest bits that hold the vocabulary. A reader finds id
``i`` in block ``i // block`` without touching other blocks. Images are the
binary rows of a Parquet table, so Spark's committer writes and any store that
Spark reads can hold them; :func:`export_shards` puts them into plain files.
"""

from __future__ import annotations

import json
import os
import struct
import zlib
from array import array
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import id_text, written

MAGIC = b"PWTK"
HEAD = struct.Struct("<4sHHIQQ")
NO_ID = -(1 << 63)


def bits_for(vocabulary: int) -> int:
    """Bits of the largest id, 1 at least."""
    return max(1, int(vocabulary - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> bytes:
    """Ids as ``bits``-wide little-endian fields, padded to whole bytes."""
    if bits in (8, 16, 32):
        return ids.astype(f"<u{bits // 8}").tobytes()
    field = (ids.astype(np.uint64)[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)
    return np.packbits(field.astype(np.uint8).ravel(), bitorder="little").tobytes()


def unpack(data: bytes | memoryview, bits: int, n: int) -> np.ndarray:
    """The first ``n`` ids of a packed block, as uint32."""
    if bits in (8, 16, 32):
        return np.frombuffer(data, f"<u{bits // 8}", n).astype(np.uint32)
    field = np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little", count=n * bits).reshape(n, bits)
    return (field.astype(np.uint32) << np.arange(bits, dtype=np.uint32)).sum(1, dtype=np.uint32)


def image(doc_ids: list[int | None], docs: list[np.ndarray], bits: int, block: int, end_id: int | None = None) -> bytes:
    """One shard image of whole documents, each with ``end_id`` after it if there is one."""
    counts = np.array([len(d) for d in docs], np.int64)
    ids = np.concatenate(docs) if docs else np.empty(0, np.uint32)
    if end_id is not None:
        ids, counts = np.insert(ids, np.cumsum(counts), end_id), counts + 1
    blocks = [pack(ids[i : i + block], bits) for i in range(0, len(ids), block)]
    index = np.empty((len(docs), 2), np.int64)
    index[:, 0] = [NO_ID if d is None else d for d in doc_ids]
    index[:, 1] = np.cumsum(counts) - counts
    offsets = np.cumsum([HEAD.size + 8 * (len(blocks) + 1) + index.nbytes, *map(len, blocks)]).astype("<u8")
    return b"".join([HEAD.pack(MAGIC, 1, bits, block, len(docs), len(ids)), offsets.tobytes(), index.astype("<i8").tobytes(), *blocks])


class Shard:
    """Random access to one image."""

    def __init__(self, data: bytes):
        magic, version, self.bits, self.block, self.documents, self.ids = HEAD.unpack_from(data)
        if magic != MAGIC or version != 1:
            raise ValueError("not a token shard")
        self.data, n = memoryview(data), -(-self.ids // self.block)
        self.offsets = np.frombuffer(data, "<u8", n + 1, HEAD.size).astype(np.int64)
        index = np.frombuffer(data, "<i8", 2 * self.documents, HEAD.size + 8 * (n + 1)).reshape(-1, 2)
        self.doc_ids, self.first = index[:, 0], np.append(index[:, 1], self.ids)

    def read(self, start: int, stop: int) -> np.ndarray:
        """Ids ``start`` to ``stop``, from the blocks that hold them only."""
        if stop <= start:
            return np.empty(0, np.uint32)
        a, b = start // self.block, -(-stop // self.block)
        parts = [unpack(self.data[self.offsets[k] : self.offsets[k + 1]], self.bits, min(self.block, self.ids - k * self.block)) for k in range(a, b)]
        return np.concatenate(parts)[start - a * self.block : stop - a * self.block]

    def document(self, k: int) -> np.ndarray:
        return self.read(int(self.first[k]), int(self.first[k + 1]))


class Memo(dict):
    """Results of a function by text, in two generations: what is still used outlives a full memo."""

    def __init__(self, make, limit: int = 500_000, longest: int = 100):
        self.make, self.limit, self.longest, self.before = make, limit, longest, {}

    def __missing__(self, key: str) -> bytes:
        out = self.before.get(key)
        if out is None:
            out = self.make(key)
        return self.keep(key, out)

    def seen(self, keys: list[str]) -> list[bytes | None]:
        """What the memo holds for ``keys``."""
        out = list(map(self.get, keys))
        if self.before:
            for k, found in enumerate(out):
                if found is None and (old := self.before.get(keys[k])) is not None:
                    out[k] = self.keep(keys[k], old)
        return out

    def keep(self, key: str, out: bytes) -> bytes:
        if len(key) <= self.longest:
            if len(self) >= self.limit:
                self.before = dict(self)
                self.clear()
            self[key] = out
        return out


def space_runs(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per byte of UTF-8: does a white-space character start here, and does one end here? Control characters 28 to 31 count too."""
    first = (data == 32) | ((data >= 9) & (data <= 13)) | ((data >= 28) & (data <= 31))
    if not (data >= 0x80).any():
        return first, first
    last, d = first.copy(), np.concatenate([data, np.zeros(2, np.uint8)])
    one, two = d[1:-1], d[2:]
    wide = (data == 0xC2) & ((one == 0x85) | (one == 0xA0))  # U+0085, U+00A0
    far = (data == 0xE1) & (((one == 0x9A) & (two == 0x80)) | ((one == 0xA0) & (two == 0x8E)))  # U+1680, U+180E
    far |= (data == 0xE2) & (((one == 0x80) & ((two <= 0x8A) | (two == 0xA8) | (two == 0xA9) | (two == 0xAF))) | ((one == 0x81) & (two == 0x9F)))  # U+2000-200A, 2028, 2029, 202F, 205F
    far |= (data == 0xE3) & (one == 0x80) & (two == 0x80)  # U+3000
    last[np.flatnonzero(wide) + 1] = True
    last[np.flatnonzero(far) + 2] = True
    return first | wide | far, last


#: Classes of ASCII bytes in the pre-tokenizer: letters, digits, white space, other characters; 4 for all else (28 to 31 are white space to some).
LETTER, DIGIT, SPACE, OTHER, UNSURE = range(5)
BYTE_CLASS = np.array([UNSURE if c >= 128 or 28 <= c <= 31 else SPACE if chr(c).isspace() else LETTER if chr(c).isalpha() else DIGIT if chr(c).isdigit() else OTHER for c in range(256)], np.uint8)


def cuts(data: np.ndarray) -> np.ndarray:
    """Per byte of UTF-8: may a text be cut before it, so that both sides have the words of the pre-tokenizer that they have together?

    A word is a contraction or a run of one class, with a space in front if there is one. So a
    cut is safe where a class ends, but for the apostrophe of a contraction; before a space between two
    characters that are no space; and after another single white-space character between two such.
    """
    first, last = space_runs(data)
    kind = BYTE_CLASS[data]
    out = np.zeros(len(data), bool)
    if len(data) < 3:
        return out
    out[1:] = (kind[1:] != kind[:-1]) & (kind[:-1] != SPACE) & (kind[1:] != UNSURE) & (kind[:-1] != UNSURE) & (data[:-1] != 39)
    out[1:-1] |= (data[1:-1] == 32) & ~last[:-2] & ~first[2:]
    out[2:] |= (kind[1:-1] == SPACE) & (data[1:-1] != 32) & ~last[:-2] & ~first[2:]
    return out


class ByteLevelEncoder:
    """Byte-level BPE of the ``tokenizers`` library behind a bounded memo of pieces.

    Texts fall apart at the :func:`cuts`. All pieces of a batch are found at once, equal
    pieces meet in a dictionary, and only pieces not met before go to the library, many
    in one call; their ids are told apart by the bytes they stand for. Texts that hold an
    added token of the file, and all texts where the file asks for anything but plain
    byte-level words, go to the library whole.
    """

    _loaded: dict[str, ByteLevelEncoder] = {}

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks share the cores already
        self.library = Tokenizer.from_file(path)
        self.size = self.library.get_vocab_size()
        added = self.library.get_added_tokens_decoder()
        self.added = [t.content for t in added.values()]
        asked = json.loads(self.library.to_str())
        words = asked["pre_tokenizer"] or {}
        self.plain = not asked["normalizer"] and words.get("type") == "ByteLevel" and not words["add_prefix_space"] and words["use_regex"]
        self.width = np.zeros(1 + max(self.library.get_vocab().values(), default=0), np.int64)
        for token, i in self.library.get_vocab().items():
            self.width[i] = len(token)  # one character of the byte-level alphabet for each byte
        self.known = Memo(self.alone)

    @classmethod
    def load(cls, path: str) -> ByteLevelEncoder:
        if path not in cls._loaded:
            cls._loaded[path] = cls(path)
        return cls._loaded[path]

    def alone(self, text: str) -> bytes:
        return array("I", self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def learn(self, pieces: list[str]) -> list[bytes]:
        """Ids of pieces that end in no white space, as little-endian unsigned 32-bit integers, from few calls: a line feed, always one id, keeps apart what has no space in front."""
        out: list[bytes] = []
        for a in range(0, len(pieces), 4096):
            part = [p if p[0] == " " else "\n" + p for p in pieces[a : a + 4096]]
            ids = np.array(self.library.encode_batch_fast(["".join(part)], add_special_tokens=False)[0].ids, "<u4")
            ends = np.searchsorted(np.cumsum(self.width[ids]), np.cumsum([len(p.encode()) for p in part]), "left") + 1
            raw, at = ids.tobytes(), 0
            for p, end in zip(part, (4 * ends).tolist(), strict=True):
                out.append(raw[at + 4 * (p[0] == "\n") : end])
                at = end
        return out

    def batch(self, texts: pa.StringArray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts (null: empty), one after the other, and their number for each text. Equal to the library's ``encode`` without special tokens."""
        texts = pc.fill_null(texts, "")
        offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
        data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]] if len(texts) else np.empty(0, np.uint8)
        offsets = offsets - offsets[0]
        filled = np.flatnonzero(np.diff(offsets))
        whole = np.zeros(len(texts), bool) if self.plain else np.ones(len(texts), bool)
        for token in self.added:
            whole |= np.asarray(pc.match_substring(texts, token))
        starts = np.zeros(len(data) + 1, bool)
        if not whole.all():
            starts[:-1] = cuts(data)
            ends = offsets[1:][filled]
            starts[ends - 1] &= BYTE_CLASS[data[ends - 1]] != SPACE  # what follows is another text
            for k in np.flatnonzero(whole).tolist():
                starts[offsets[k] : offsets[k + 1]] = False
        starts[offsets[:-1][filled]] = True
        at = np.flatnonzero(starts[:-1])
        pieces = pa.StringArray.from_buffers(len(at), pa.py_buffer(np.append(at, len(data)).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data))).dictionary_encode()
        unique, number = pieces.dictionary.to_pylist(), np.asarray(pieces.indices)
        if whole.any():  # an added token may lie in a piece: the whole text is one piece, and not one for the memo's joined calls
            odd = set(number[np.searchsorted(at, offsets[:-1][whole & (np.diff(offsets) > 0)])].tolist())
        else:
            odd = set()
        found = self.known.seen(unique)
        for k in odd:
            found[k] = self.alone(unique[k])
        missing = [k for k, f in enumerate(found) if f is None]
        fresh = [k for k in missing if not (unique[k][0].isspace() and unique[k][0] != " " or unique[k][-1].isspace() or "\u180e" in unique[k])]
        for k, ids in zip(fresh, self.learn([unique[k] for k in fresh]), strict=True):
            found[k] = self.known.keep(unique[k], ids)
        for k in missing:
            if found[k] is None:
                found[k] = self.alone(unique[k])
        taken = pa.array(found, pa.large_binary()).take(pieces.indices)
        ends = np.frombuffer(taken.buffers()[1], np.int64)[: len(taken) + 1] // 4 if len(taken) else np.zeros(1, np.int64)
        ids = np.frombuffer(taken.buffers()[2] or b"", "<u4")[: ends[-1]]
        return ids, np.diff(ends[np.searchsorted(at, offsets)])

    def encode(self, text: str | None) -> np.ndarray:
        return self.batch(pa.array([text], pa.string()))[0]


def by_bytes(texts: pa.StringArray, most: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes of text; a longer text stands alone."""
    sizes = np.asarray(pc.fill_null(pc.binary_length(texts), 0)).astype(np.int64)
    block = np.cumsum(sizes) // most
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(block)) + 1, [len(texts)]]).tolist()
    return zip(cuts, cuts[1:], strict=False)


def encode_shards(docs: DataFrame, tokenizer: str, end_id: int = 0, block: int = 4096, shard_ids: int = 1 << 20, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(part, seq, before, n_ids, payload)``: shard images in ascending id order, written and read back.

    ``part`` is the range partition, ``seq`` the image within it, ``before`` the ids of
    earlier images of the partition. Null text is empty; every document gets ``end_id``.
    Null ids come first; rows that repeat an id follow each other by text, and the first
    characters of the text also cut the ranges, so no id is bound to one task. An empty
    table gives no shards.
    """
    bits = bits_for(ByteLevelEncoder.load(tokenizer).size)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, seq, before = ByteLevelEncoder.load(tokenizer), TaskContext.get().partitionId(), 0, 0
        names, kept, total = [], [], 0

        def shard() -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "seq": pa.array([seq], pa.int32()), "before": [before], "n_ids": [total], "payload": pa.array([image(names, kept, bits, block, end_id)], pa.binary())})

        for b in batches:
            texts, doc_ids = b.column(1), b.column(0).to_pylist()
            for i, j in by_bytes(texts):
                ids, count = encoder.batch(texts.slice(i, j - i))
                ends = np.cumsum(count).tolist()
                for doc_id, start, end in zip(doc_ids[i:j], [0, *ends], ends, strict=False):
                    names.append(doc_id)
                    kept.append(ids[start:end])
                    total += end - start + 1
                    if total >= shard_ids:
                        yield shard()
                        names, kept, total, seq, before = [], [], 0, seq + 1, before + total
        if names:
            yield shard()

    order = [F.col("doc_id").asc_nulls_first(), F.substring("text", 1, 64)]
    ordered = id_text(docs, id_col, text_col).repartitionByRange(*order).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    return written(ordered.mapInArrow(run, "part int, seq int, before long, n_ids long, payload binary"))


def read_shards(shards: DataFrame) -> DataFrame:
    """``(doc_id, start, n_tokens, ids_crc32)`` from the images alone; ``start`` counts ids over all shards."""
    sizes = shards.groupBy("part").agg(F.sum("n_ids").alias("held"))
    earlier = F.sum("held").over(Window.orderBy("part")) - F.col("held")
    base = F.broadcast(sizes.select(F.col("part").alias("p"), earlier.alias("earlier")))  # a row for each range partition, whose number a setting bounds

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for first, payload in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                shard = Shard(payload.as_py())
                ids = memoryview(shard.read(0, shard.ids).astype("<u4", copy=False))
                at = shard.first.tolist()
                sums = [zlib.crc32(ids[i:j]) for i, j in zip(at, at[1:], strict=False)]
                names = pa.array(shard.doc_ids, mask=shard.doc_ids == NO_ID)
                yield pa.RecordBatch.from_arrays([names, pa.array(shard.first[:-1] + first), pa.array(np.diff(shard.first)), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    joined = shards.join(base, F.col("part") == F.col("p")).select((F.col("earlier") + F.col("before")).alias("base"), "payload")
    return joined.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def export_shards(shards: DataFrame, folder: str) -> list[str]:
    """Each image as one ``.pwtk`` file, streamed one at a time to a local folder; for use outside Spark."""
    Path(folder).mkdir(parents=True, exist_ok=True)
    names = []
    for r in shards.orderBy("part", "seq").toLocalIterator():
        names.append(str(Path(folder, f"{r.part:06d}-{r.seq:06d}.pwtk")))
        Path(names[-1]).write_bytes(r.payload)
    return names
