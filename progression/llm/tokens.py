"""Token ids as wavelet-matrix shards.

A shard file holds the token ids of a run of documents as bit planes, highest
bit first, each stably partitioned by the bits above it (a wavelet matrix).
Planes are compressed in blocks, and the file has a rank directory over each:
the ones before every 1024 bits. Token access, counting and occurrence lookup
work on the one compressed file (``ShardReader``): rank takes a directory
entry and part of one block, select a search in the directory and part of one
block, and only blocks that are asked for are inflated.

Encoding is memoised by text piece: the pre-tokenizer always cuts before a
single space that a visible character follows, so texts are cut there, each
distinct piece is encoded once per worker, and ids are gathered with NumPy.
Texts that hold an added token of the vocabulary (such as an end mark written
out) are encoded whole, as the tokenizer finds these before it cuts anything.

Defined cases: null text counts as empty and has the end id alone; documents
are ordered by id, nulls first, ties by text hash; repeated rows are kept; an
empty table writes no shard; extra columns are ignored; invalid UTF-8 is
decoded with replacement characters; a very long text is encoded whole and
makes a longer shard.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progression.llm.kernel import _BYTE, U, chunks, mix, powers, trim
from progression.llm.shared import fresh_path, map_arrow, materialise, plain_reads, small_batches, table

END_ID = 2
VOCABULARY = "byte_bpe_50k.json"
#: Tokens per shard: the file stays near this many times two bytes at most.
SHARD_TOKENS = 2 << 20
#: Text bytes encoded at a time.
ENCODE_BYTES = 1 << 20
#: Pieces of text that a worker remembers (about 40 bytes each).
REMEMBERED = 2_000_000
#: Bits between the entries of a rank directory, and bits of a plane that are compressed together.
_RANK_BITS = 1024
_BLOCK_BITS = 1 << 19

#: Bytes that may follow a space at which a text is cut: visible ASCII and lead bytes of characters that are no blanks.
_NEXT = np.zeros(256, bool)
_NEXT[[*range(0x21, 0x7F), 0xC3, *range(0xC4, 0xE1), *range(0xE4, 0xF5)]] = True


class PieceEncoder:
    """Token ids of texts by memoised pieces; equal to encoding each whole text."""

    def __init__(self, path: str, most: int = REMEMBERED):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        size = self.tokenizer.get_vocab_size()
        self.bits = max(1, (size - 1).bit_length())
        self.kind = np.uint16 if self.bits <= 16 else np.uint32
        self.added = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.opens = np.zeros(size, bool)
        for token, k in self.tokenizer.get_vocab().items():
            self.opens[k] = token.startswith("Ġ")
        self.most = most
        self._reset()

    def _reset(self) -> None:
        """Two sorted tables of piece hash, place and number of ids: a large one and a small one that grows into it."""
        none = lambda: (np.zeros(0, U), np.zeros(0, np.uint32), np.zeros(0, np.uint16))
        self.tables = [none(), none()]
        self.flat = np.zeros(0, self.kind)

    @staticmethod
    def _merge(one: tuple, two: tuple) -> tuple:
        keys = np.concatenate([one[0], two[0]])
        order = np.argsort(keys, kind="stable").astype(np.uint32)
        return keys[order], np.concatenate([one[1], two[1]])[order], np.concatenate([one[2], two[2]])[order]

    def _look(self, uniq: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Place and number of the ids of pieces, and which are known."""
        at, size, known = np.zeros(len(uniq), np.int64), np.zeros(len(uniq), np.int64), np.zeros(len(uniq), bool)
        for keys, places, sizes in self.tables:
            if len(keys):
                pos = np.minimum(np.searchsorted(keys, uniq), len(keys) - 1)
                hit = keys[pos] == uniq
                at[hit], size[hit] = places[pos[hit]], sizes[pos[hit]]
                known |= hit
        return at, size, known

    def _learn(self, keys: np.ndarray, ids: np.ndarray, size: np.ndarray) -> None:
        at = len(self.flat) + np.cumsum(size) - size
        self.flat = np.concatenate([self.flat, ids])
        order = np.argsort(keys)
        self.tables[1] = self._merge(self.tables[1], (keys[order], at[order].astype(np.uint32), size[order].astype(np.uint16)))
        if len(self.tables[1][0]) > self.most // 16:
            self.tables = [self._merge(*self.tables), (np.zeros(0, U), np.zeros(0, np.uint32), np.zeros(0, np.uint16))]

    def _fresh(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of new pieces one after another and how many each has; plain ones (one space, in front) go through in one long string."""
        # An added token with a space in it could arise where pieces are joined.
        apt = not any(b" " in x for x in self.added)
        plain = np.array([apt and p[:1] == b" " and p.count(b" ") == 1 for p in pieces])
        apart, size = np.flatnonzero(~plain), np.zeros(len(pieces), np.int64)
        joined = np.zeros(0, self.kind)
        if plain.any():
            own = [p for p, ok in zip(pieces, plain.tolist(), strict=True) if ok]
            parts = (b"".join(own[k : k + 8192]).decode("utf-8", "replace") for k in range(0, len(own), 8192))
            joined = np.concatenate([np.array(self.tokenizer.encode_batch_fast([x], add_special_tokens=False)[0].ids, self.kind) for x in parts])
            cuts = np.flatnonzero(self.opens[joined])
            if len(cuts) == plain.sum() and cuts[0] == 0:
                size[plain] = np.diff(np.append(cuts, len(joined)))
            else:
                apart, joined = np.arange(len(pieces)), joined[:0]
        alone = [np.array(e.ids, self.kind) for e in self.tokenizer.encode_batch_fast([pieces[k].decode("utf-8", "replace") for k in apart], add_special_tokens=False)]
        size[apart] = [len(x) for x in alone]
        out = np.empty(size.sum(), self.kind)
        own = np.zeros(len(pieces), bool)
        own[apart] = True
        mask = np.repeat(own, size)
        out[~mask] = joined
        out[mask] = np.concatenate([*alone, joined[:0]])
        return out, size

    def _marked(self, raw: bytes, offsets: np.ndarray) -> np.ndarray:
        """Whether each row holds the content of an added token."""
        out = np.zeros(len(offsets) - 1, bool)
        for content in self.added:
            at = raw.find(content)
            while at >= 0:
                row = int(np.searchsorted(offsets, at, "right")) - 1
                inside = at + len(content) <= offsets[row + 1]
                out[row] |= inside
                at = raw.find(content, int(offsets[row + 1]) if inside else at + 1)
        return out

    def encode(self, data: np.ndarray, offsets: np.ndarray, end_id: int | None = END_ID) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows one after another, the end id behind each, and the number of ids of each row."""
        rows, raw = len(offsets) - 1, data.tobytes()
        marked = self._marked(raw, offsets)
        if marked.any():
            size = np.diff(offsets)
            flat, counts = self._by_pieces(data[~np.repeat(marked, size)], np.concatenate([[0], np.cumsum(np.where(marked, 0, size))]))
            texts = [raw[offsets[k] : offsets[k + 1]].decode("utf-8", "replace") for k in np.flatnonzero(marked)]
            whole = [np.array(self.tokenizer.encode(x, add_special_tokens=False).ids, self.kind) for x in texts]
            counts[marked] = [len(x) for x in whole]
            mask = np.repeat(marked, counts)
            both = np.empty(len(mask), self.kind)
            both[~mask], both[mask] = flat, np.concatenate(whole)
            flat = both
        else:
            flat, counts = self._by_pieces(data, offsets)
        if end_id is None:
            return flat, counts
        out = np.full(len(flat) + rows, end_id, self.kind)
        out[np.arange(len(flat)) + np.repeat(np.arange(rows), counts)] = flat
        return out, counts + 1

    def _by_pieces(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows one after another and the number of ids of each row; no row holds an added token."""
        rows, n = len(offsets) - 1, len(data)
        if n:
            follows = np.zeros(n, bool)
            follows[:-1] = _NEXT[data[1:]]
            cut = (data == 0x20) & follows
            full = np.flatnonzero(np.diff(offsets))
            cut[offsets[1:][full] - 1] &= False
            cut[offsets[:-1][full]] = True
            starts = np.flatnonzero(cut)
            ends = np.append(starts[1:], n)
            up, down = powers(n)
            hashed = mix(np.add.reduceat(_BYTE[data] * up[:n], starts) * down[starts] ^ (ends - starts).astype(U))
            order = np.argsort(hashed)
            ranked = hashed[order]
            first = np.ones(len(ranked), bool)
            first[1:] = ranked[1:] != ranked[:-1]
            uniq, sample = ranked[first], order[first]
            inverse = np.empty(len(ranked), np.int64)
            inverse[order] = np.cumsum(first) - 1
            at, length, known = self._look(uniq)
            new = np.flatnonzero(~known)
            if len(new):
                raw = data.tobytes()
                wanted = [raw[a:b] for a, b in zip(starts[sample[new]].tolist(), ends[sample[new]].tolist(), strict=True)]
                ids, fresh = self._fresh(wanted)
                at[new], length[new] = len(self.flat) + np.cumsum(fresh) - fresh, fresh
                source = np.concatenate([self.flat, ids]) if fresh.max() > 0xFFFF else None
                if source is None:
                    self._learn(uniq[new], ids, fresh)
            else:
                source = None
            size, begin = length[inverse], at[inverse]
            before = np.concatenate([[0], np.cumsum(size)])
            piece = np.concatenate([np.searchsorted(starts, offsets[:-1]), [len(starts)]])
            counts = before[piece[1:]] - before[piece[:-1]]
            flat = (self.flat if source is None else source)[np.repeat(begin - before[:-1], size) + np.arange(before[-1])]
            if sum(len(t[0]) for t in self.tables) > self.most:
                self._reset()
        else:
            counts, flat = np.zeros(rows, np.int64), np.zeros(0, self.kind)
        return flat, counts


_encoders: dict[str, PieceEncoder] = {}


def encoder_for(path: str) -> PieceEncoder:
    """The encoder of this worker process; what it has learnt serves its later tasks."""
    if path not in _encoders:
        _encoders[path] = PieceEncoder(path)
    return _encoders[path]


class WaveletMatrix:
    """Bit planes of a sequence with rank and select.

    ``ones`` is the rank directory; a subclass may fetch the bytes of a plane
    in its own way (``plane_bytes``).
    """

    def __init__(self, planes: np.ndarray | None, zeros: np.ndarray, ones: np.ndarray, n: int, bits: int):
        self.planes, self.zeros, self.ones, self.n, self.bits = planes, zeros, ones, n, bits

    @classmethod
    def of(cls, ids: np.ndarray, bits: int) -> WaveletMatrix:
        now, planes, zeros = ids, [], []
        for level in range(bits - 1, -1, -1):
            bit = (now >> now.dtype.type(level)) & now.dtype.type(1) != 0
            planes.append(np.packbits(bit, bitorder="little"))
            low = now[~bit]
            zeros.append(len(low))
            now = np.concatenate([low, now[bit]])
        planes = np.array(planes).reshape(bits, -1)
        step = _RANK_BITS // 8
        wide = np.pad(planes, ((0, 0), (0, -planes.shape[1] % step))).reshape(bits, -1, step // 8, 8).view(np.uint64)[..., 0]
        ones = np.concatenate([np.zeros((bits, 1), np.int64), np.cumsum(np.bitwise_count(wide).sum(axis=2, dtype=np.int64), axis=1)], axis=1)
        return cls(planes, np.array(zeros, np.int64), ones, len(ids), bits)

    def plane_bytes(self, k: int, start: int, end: int) -> np.ndarray:
        """Bytes ``start`` to ``end`` of a plane."""
        return self.planes[k, start:end]

    def decode(self) -> np.ndarray:
        """All values, rebuilt from the lowest plane up."""
        kind = np.uint16 if self.bits <= 16 else np.uint32
        below = np.zeros(self.n, kind)
        for k in range(self.bits - 1, -1, -1):
            bit = np.unpackbits(self.plane_bytes(k, 0, -(-self.n // 8)), count=self.n, bitorder="little").view(bool)
            here = np.empty(self.n, kind)
            z = self.zeros[k]
            here[~bit] = below[:z]
            here[bit] = below[z:] | kind(1 << (self.bits - 1 - k))
            below = here
        return below

    def _rank1(self, k: int, at: int) -> int:
        block = at // _RANK_BITS
        tail = self.plane_bytes(k, block * _RANK_BITS // 8, (at + 7) // 8)
        return int(self.ones[k, block]) + int(np.unpackbits(tail, bitorder="little")[: at - block * _RANK_BITS].sum())

    def _bit(self, k: int, at: int) -> int:
        return int(self.plane_bytes(k, at // 8, at // 8 + 1)[0]) >> (at % 8) & 1

    def access(self, at: int) -> int:
        """The value at a position."""
        value = 0
        for k in range(self.bits):
            b = self._bit(k, at)
            one = self._rank1(k, at)
            at = int(self.zeros[k]) + one if b else at - one
            value = value << 1 | b
        return value

    def _range(self, value: int, start: int, end: int) -> tuple[int, int]:
        for k in range(self.bits):
            a, b = self._rank1(k, start), self._rank1(k, end)
            if value >> (self.bits - 1 - k) & 1:
                start, end = int(self.zeros[k]) + a, int(self.zeros[k]) + b
            else:
                start, end = start - a, end - b
        return start, end

    def count(self, value: int, start: int = 0, end: int | None = None) -> int:
        """Occurrences of a value in a range."""
        if value < 0 or value >> self.bits:
            return 0
        a, b = self._range(value, start, self.n if end is None else end)
        return b - a

    def counts_before(self, value: int, at: np.ndarray) -> np.ndarray:
        """Occurrences of a value before each of many positions: one rank of all of them for each plane."""
        at = np.concatenate([np.asarray(at, np.int64), np.zeros(1, np.int64)])
        size = -(-self.n // 8)
        for k in range(self.bits):
            raw = self.plane_bytes(k, 0, size)
            wide = np.concatenate([raw, np.zeros(8 - size % 8, np.uint8)]).view("<u8")
            before = np.concatenate([[0], np.cumsum(np.bitwise_count(wide), dtype=np.int64)])
            word = at // 64
            part = wide[word] & ((np.uint64(1) << (at % 64).astype(np.uint64)) - np.uint64(1))
            one = before[word] + np.bitwise_count(part)
            at = self.zeros[k] + one if value >> (self.bits - 1 - k) & 1 else at - one
        return at[:-1] - at[-1]

    def rank(self, value: int, at: int) -> int:
        """Occurrences of a value before a position."""
        return self.count(value, 0, at)

    def _select_bit(self, k: int, bit: int, nth: int) -> int:
        before = self.ones[k] if bit else np.arange(self.ones.shape[1]) * _RANK_BITS - self.ones[k]
        block = int(np.searchsorted(before, nth, "right")) - 1
        start = block * _RANK_BITS
        piece = np.unpackbits(self.plane_bytes(k, start // 8, min(start + _RANK_BITS, self.n + 7) // 8 + 1), bitorder="little")[: self.n - start]
        return start + int(np.flatnonzero(piece == bit)[nth - int(before[block])])

    def select(self, value: int, nth: int) -> int:
        """Position of the ``nth`` (from 0) occurrence of a value; -1 if there are fewer."""
        if value < 0 or value >> self.bits:
            return -1
        a, b = self._range(value, 0, self.n)
        if not 0 <= nth < b - a:
            return -1
        at = a + nth
        for k in range(self.bits - 1, -1, -1):
            bit = value >> (self.bits - 1 - k) & 1
            at = self._select_bit(k, bit, at - int(self.zeros[k]) if bit else at)
        return at

    def locate(self, value: int) -> list[int]:
        """All positions of a value."""
        return [self.select(value, k) for k in range(self.count(value))]


_MAGIC = b"WVMX0002"
_HEAD = "<8sqqqqq6q"


def _squeeze(x: np.ndarray) -> bytes:
    return pa.compress(np.ascontiguousarray(x).tobytes(), "zstd", asbytes=True) if x.size else b""


def _blocks_of(n: int) -> list[tuple[int, int]]:
    """Byte ranges of a plane that are compressed together."""
    size, step = -(-n // 8), _BLOCK_BITS // 8
    return [(a, min(a + step, size)) for a in range(0, size, step)]


def to_bytes(part: int, seq: int, doc_ids: np.ndarray, known: np.ndarray, counts: np.ndarray, ids: np.ndarray, bits: int) -> bytes:
    """A shard file: header, document directory, zero counts, rank directory, sizes of the plane blocks, plane blocks."""
    matrix = WaveletMatrix.of(ids, bits)
    blocks = [_squeeze(matrix.planes[k, a:b]) for k in range(bits) for a, b in _blocks_of(len(ids))]
    # Within a directory only the steps are stored; each fits 16 bits.
    steps = np.diff(matrix.ones, axis=1).astype("<u2")
    lengths = np.array([len(x) for x in blocks], "<i8")
    sections = [_squeeze(x) for x in (doc_ids.astype("<i8"), known.astype(np.uint8), counts.astype("<i8"), matrix.zeros.astype("<i8"), steps, lengths)]
    return struct.pack(_HEAD, _MAGIC, part, seq, len(ids), len(counts), bits, *map(len, sections)) + b"".join(sections) + b"".join(blocks)


def header(blob: bytes) -> tuple[int, int, int, int, int]:
    """Part, sequence number in it, tokens, documents, bits of a shard file."""
    return struct.unpack_from(_HEAD, blob)[1:6]


class ShardReader(WaveletMatrix):
    """A shard file's documents and its matrix, whose plane blocks are inflated when they are first asked for."""

    def __init__(self, blob: bytes):
        magic, self.part, self.seq, n, docs, bits, *sizes = struct.unpack_from(_HEAD, blob)
        if magic != _MAGIC:
            raise ValueError("not a wavelet shard")
        ranges = _blocks_of(n)
        at, raw = struct.calcsize(_HEAD), []
        for size, most in zip(sizes, (8 * docs, docs, 8 * docs, 8 * bits, 2 * bits * -(-n // _RANK_BITS), 8 * bits * len(ranges)), strict=True):
            raw.append(pa.decompress(blob[at : at + size], most, "zstd", asbytes=True) if most else b"")
            at += size
        self.doc_ids, self.known, self.counts = np.frombuffer(raw[0], "<i8"), np.frombuffer(raw[1], np.uint8).astype(bool), np.frombuffer(raw[2], "<i8")
        steps = np.frombuffer(raw[4], "<u2").reshape(bits, -1) if n else np.zeros((bits, 0))
        ones = np.concatenate([np.zeros((bits, 1), np.int64), np.cumsum(steps, axis=1, dtype=np.int64)], axis=1)
        super().__init__(None, np.frombuffer(raw[3], "<i8"), ones, n, bits)
        self._blob, self._ranges, self._held = blob, ranges, {}
        self._places = at + np.concatenate([[0], np.cumsum(np.frombuffer(raw[5], "<i8"))]).astype(np.int64)

    def _block(self, k: int, number: int) -> np.ndarray:
        key = (k, number)
        if key not in self._held:
            i = k * len(self._ranges) + number
            a, b = self._ranges[number]
            self._held[key] = np.frombuffer(pa.decompress(self._blob[self._places[i] : self._places[i + 1]], b - a, "zstd", asbytes=True), np.uint8)
        return self._held[key]

    def plane_bytes(self, k: int, start: int, end: int) -> np.ndarray:
        step = _BLOCK_BITS // 8
        end = min(end, -(-self.n // 8))
        if start >= end:
            return np.zeros(0, np.uint8)
        one, last = start // step, (end - 1) // step
        if one == last:
            return self._block(k, one)[start - one * step : end - one * step]
        return np.concatenate([self._block(k, j) for j in range(one, last + 1)])[start - one * step : end - one * step]

    @property
    def inflated(self) -> int:
        """Plane blocks inflated so far."""
        return len(self._held)


def write_shards(docs: DataFrame, path: str, tokenizer: str, shard_tokens: int = SHARD_TOKENS, end_id: int = END_ID) -> None:
    """Encode all documents in ascending id order and write one file per shard under ``path``.

    One range shuffle orders the documents; each task cuts its run into shards
    of about ``shard_tokens`` tokens. Files go through Spark's committer, so a
    retried task leaves no half-written shard, on any Hadoop file system.
    """

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        from pyspark import TaskContext

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        part, seq = TaskContext.get().partitionId(), 0
        encoder = encoder_for(tokenizer)
        held, size = [], 0

        def flush() -> pa.RecordBatch:
            blob = to_bytes(part, seq, *(np.concatenate([h[k] for h in held]) for k in range(4)), encoder.bits)
            return pa.RecordBatch.from_pydict({"blob": pa.array([blob], pa.binary())})

        for batch in batches:
            doc_id = batch.column(0)
            known = np.asarray(doc_id.is_valid())
            numbers = doc_id.fill_null(0).to_numpy()
            for at, to, data, offsets in chunks(batch.column(1), ENCODE_BYTES):
                ids, counts = encoder.encode(data, offsets, end_id)
                held.append((numbers[at:to], known[at:to], counts, ids))
                size += len(ids)
                if size >= shard_tokens:
                    yield flush()
                    held, size, seq = [], 0, seq + 1
                    trim()
        if held:
            yield flush()

    body = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text"))
    ordered = body.repartitionByRange("doc_id").sortWithinPartitions("doc_id", F.xxhash64("text"))
    blobs = map_arrow(ordered, encode, "blob binary")
    # The text writer puts a string's bytes out as they are, and one line end behind each file's only row.
    with small_batches(docs.sparkSession), plain_reads(docs.sparkSession):
        blobs.select(F.col("blob").cast("string").alias("value")).write.option("maxRecordsPerFile", 1).option("lineSep", "\n").text(path)


def read_shards(spark: SparkSession, path: str, end_id: int = END_ID) -> DataFrame:
    """Documents of all shard files: ``part, seq, doc_id, offset, n_tokens, ids_crc32, n_end_ids``, ids decoded from the planes, end ids counted in them."""

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column(0):
                raw = blob.as_py()
                shard = ShardReader(raw)
                counts, ends = shard.counts, np.cumsum(shard.counts)
                before = shard.counts_before(end_id, np.concatenate([[0], ends]))
                ids = shard.decode().astype("<u4")
                crc = [zlib.crc32(ids[e - c : e]) for e, c in zip(ends.tolist(), counts.tolist(), strict=True)]
                n = len(counts)
                yield pa.RecordBatch.from_pydict(
                    {"part": np.full(n, shard.part), "seq": np.full(n, shard.seq), "doc_id": pa.array(shard.doc_ids, pa.int64(), mask=~shard.known), "offset": ends - counts, "n_tokens": counts, "ids_crc32": pa.array(crc, pa.int64()), "n_end_ids": np.diff(before)}
                )
                trim()

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("content")
    return map_arrow(files, decode, "part long, seq long, doc_id long, offset long, n_tokens long, ids_crc32 long, n_end_ids long")


def with_starts(rows: DataFrame) -> DataFrame:
    """Replace shard-local offsets by corpus-wide ``start``.

    Shards are totalled first, then the shards of each part in a window of its
    own; only one number for each part (a task of the writer) is ordered globally.
    """
    rows = materialise(rows, "shard-rows")
    shards = rows.groupBy("part", "seq").agg(F.sum("n_tokens").alias("n"))
    inside = shards.select("part", "seq", (F.sum("n").over(Window.partitionBy("part").orderBy("seq")) - F.col("n")).alias("inside"))
    parts = shards.groupBy("part").agg(F.sum("n").alias("n"))
    before = parts.select(F.col("part").alias("_part"), (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    base = inside.join(before, inside["part"] == before["_part"]).select("part", "seq", (F.col("before") + F.col("inside")).alias("base"))
    return rows.join(base, ["part", "seq"]).select("doc_id", (F.col("base") + F.col("offset")).alias("start"), "n_tokens", "ids_crc32", "n_end_ids")


def vocabulary_path(name: str = VOCABULARY) -> str:
    """Where the installed public vocabulary file is."""
    from progression import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encode_corpus(docs: DataFrame, tokenizer: str | None = None, path: str | None = None) -> DataFrame:
    """Write the shards and describe every document from the files read back."""
    spark = docs.sparkSession
    path = path or fresh_path(spark, "shards")
    write_shards(docs, path, tokenizer or vocabulary_path())
    return with_starts(read_shards(spark, path))


def op4_wavelet_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents encoded, written as wavelet shards and read back."""
    return encode_corpus(table(spark, sf_dir, "documents"))


QUERIES = {"op4_wavelet_shards": op4_wavelet_shards}
ORACLES: dict = {}
