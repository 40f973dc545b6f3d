"""Benchmark decontamination over a distributed positional inverted index.

The training side is stored as index segments, each the postings of a run of
documents: sorted term hashes, posting counts, and word positions in term
order. A test phrase is found in a segment by taking the postings of its
rarest term there and intersecting them with the offset-adjusted lists of the
other terms, rarest first; all phrases of a block advance together. The same
postings give proximity matches: all terms of a phrase inside a run of half as
many words again, in any order.

The test set is taken in blocks of bounded size. A block's phrases are
broadcast, searched, and given up before the next; only what they hit is
written, to one table, so neither the driver nor the plan grows with the test
set.

Words are lower-cased (A-Z) runs of digits, letters and non-ASCII characters.
Defined cases: null or empty texts have no words and match nothing; an item
with no word is no phrase; a null item id is the empty string, repeated item
ids count once; repeated documents are judged one by one; empty tables give
empty results or no hits; of the documents, only the named columns are read,
so clashing extra columns do no harm; a very long text is a segment of its own
and takes about 100 bytes of a worker for each of its words; a very long item
is a block of its own.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.llm.kernel import ALNUM_WORDS, U, chunks, trim, words
from progression.llm.shared import fresh_path, keep, light, map_arrow, materialise, scratch, small_batches, table

WINDOW = 10
#: Test text per block (a broadcast of about 15 times that); one at a time, so this bounds what is broadcast.
BLOCK_BYTES = 2 << 20
#: Text bytes in an index segment: a task takes about 100 bytes for each while it makes or searches one.
SEGMENT_BYTES = 1 << 20
_SEGMENT = "segment long, doc_ids array<long>, prints array<long>, lengths array<long>, n_words long, n_terms long, terms binary, counts binary, positions binary"
_FOUND = "segment long, row long, spans array<struct<start:long,end:long>>, items array<string>, near array<string>"


def reach_of(size: int) -> int:
    """Words in which all terms of a phrase of ``size`` words must lie to be near each other."""
    return size + size // 2


def _pack(x: np.ndarray) -> bytes:
    return pa.compress(x.tobytes(), "zstd", asbytes=True) if len(x) else b""


def _unpack(blob: bytes, kind, n: int) -> np.ndarray:
    return np.frombuffer(pa.decompress(blob, n * np.dtype(kind).itemsize, "zstd"), kind) if n else np.zeros(0, kind)


@dataclass
class Segment:
    """Postings of one run of documents, as read back from storage."""

    doc_ids: list
    first: np.ndarray
    terms: np.ndarray
    counts: np.ndarray
    positions: np.ndarray

    @classmethod
    def of_words(cls, doc_ids: list, hashes: np.ndarray, first: np.ndarray) -> Segment:
        order = np.argsort(hashes)
        ranked = hashes[order]
        fresh = np.ones(len(ranked), bool)
        fresh[1:] = ranked[1:] != ranked[:-1]
        at = np.flatnonzero(fresh)
        group = (np.cumsum(fresh) - 1).astype(U)
        keyed = np.sort((group << U(32)) | order.astype(U))
        return cls(doc_ids, first, ranked[at], np.diff(np.append(at, len(ranked))).astype(np.uint32), (keyed & U(0xFFFFFFFF)).astype(np.uint32))

    def row(self, segment: int, prints: list) -> dict:
        gaps = np.diff(self.positions.astype(np.int64), prepend=0).astype(np.int32)
        return {"segment": segment, "doc_ids": self.doc_ids, "prints": prints, "lengths": np.diff(self.first).tolist(), "n_words": int(self.first[-1]), "n_terms": len(self.terms), "terms": _pack(self.terms), "counts": _pack(self.counts), "positions": _pack(gaps)}

    @classmethod
    def of_row(cls, r: dict) -> Segment:
        first = np.concatenate([[0], np.cumsum(np.array(r["lengths"], np.int64))]).astype(np.int64)
        terms = _unpack(r["terms"], np.uint64, r["n_terms"])
        counts = _unpack(r["counts"], np.uint32, r["n_terms"])
        return cls(r["doc_ids"], first, terms, counts, np.cumsum(_unpack(r["positions"], np.int32, r["n_words"]), dtype=np.int64).astype(np.uint32))

    def lookup(self, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank of each wanted term here and its number of postings (0 if absent)."""
        if not len(self.terms):
            return np.zeros(wanted.shape, np.int64), np.zeros(wanted.shape, np.int64)
        at = np.minimum(np.searchsorted(self.terms, wanted), len(self.terms) - 1)
        return at, np.where(self.terms[at] == wanted, self.counts[at], 0).astype(np.int64)

    def keyed(self) -> np.ndarray:
        """All postings as sorted (term rank, position) keys."""
        return (np.repeat(np.arange(len(self.terms), dtype=U), self.counts) << U(32)) | self.positions.astype(U)

    def document(self, position: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.first, position, "right") - 1


def match(segment: Segment, keyed: np.ndarray, phrases: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Exact occurrences of equally long phrases (rows of term hashes): phrase index and start position."""
    none = np.zeros(0, np.int64), np.zeros(0, np.int64)
    rank, count = segment.lookup(phrases)
    alive = np.flatnonzero((count > 0).all(axis=1))
    if not len(alive):
        return none
    rank, count = rank[alive], count[alive]
    order = np.argsort(count, axis=1, kind="stable")
    ends = np.cumsum(segment.counts, dtype=np.int64)
    pick = lambda a, j: np.take_along_axis(a, order[:, j : j + 1], 1)[:, 0]
    rarest, n = pick(rank, 0), pick(count, 0)
    which = np.repeat(np.arange(len(alive)), n)
    local = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
    start = segment.positions[(ends[rarest] - n)[which] + local].astype(np.int64) - order[which, 0]
    fits = (start >= 0) & (start + phrases.shape[1] <= segment.first[-1])
    which, start = which[fits], start[fits]
    for j in range(1, phrases.shape[1]):
        if not len(which):
            return none
        offset = order[which, j]
        key = (rank[which, offset].astype(U) << U(32)) | (start + offset).astype(U)
        at = np.minimum(np.searchsorted(keyed, key), len(keyed) - 1)
        hit = keyed[at] == key
        which, start = which[hit], start[hit]
    whole = segment.document(start) == segment.document(start + phrases.shape[1] - 1)
    return alive[which[whole]], start[whole]


def near(segment: Segment, keyed: np.ndarray, phrases: np.ndarray, within: int) -> tuple[np.ndarray, np.ndarray]:
    """Phrases all of whose terms lie in some run of ``within`` words of a document, in any order: phrase index and document, each pair once.

    Every occurrence of a phrase's rarest term must have all other terms within
    reach, rarest first; the few that do are then looked at word by word.
    """
    none = np.zeros(0, np.int64), np.zeros(0, np.int64)
    rank, count = segment.lookup(phrases)
    alive = np.flatnonzero((count > 0).all(axis=1))
    if not len(alive):
        return none
    rank, count = rank[alive], count[alive]
    order = np.argsort(count, axis=1, kind="stable")
    ends = np.cumsum(segment.counts, dtype=np.int64)
    pick = lambda a, j: np.take_along_axis(a, order[:, j : j + 1], 1)[:, 0]
    rarest, n = pick(rank, 0), pick(count, 0)
    which = np.repeat(np.arange(len(alive)), n)
    local = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
    anchor = segment.positions[(ends[rarest] - n)[which] + local].astype(np.int64)
    low = np.maximum(anchor - within + 1, segment.first[segment.document(anchor)])
    for j in range(1, phrases.shape[1]):
        term = rank[which, order[which, j]].astype(U) << U(32)
        at = np.minimum(np.searchsorted(keyed, term | low.astype(U)), len(keyed) - 1)
        hit = (keyed[at] >= term | low.astype(U)) & (keyed[at] <= term | (anchor + within - 1).astype(U))
        which, anchor, low = which[hit], anchor[hit], low[hit]
    found = set()
    for w, p, a in zip(which.tolist(), anchor.tolist(), low.tolist(), strict=True):
        doc = int(segment.document(p))
        if (w, doc) in found:
            continue
        z = min(p + within, int(segment.first[doc + 1]))
        places = []
        for k, r in enumerate(sorted(set(rank[w].tolist()))):
            x, y = np.searchsorted(keyed, np.array([(r << 32) | a, (r << 32) | z], U))
            places += [(q, k) for q in (keyed[x:y] & U(0xFFFFFFFF)).tolist()]
        last = [-1] * len(set(rank[w].tolist()))
        for q, k in sorted(places):
            last[k] = q
            if min(last) >= 0 and q - min(last) < within:
                found.add((w, doc))
                break
    pairs = np.array(sorted(found), np.int64).reshape(-1, 2)
    return alive[pairs[:, 0]], pairs[:, 1]


@dataclass
class Phrases:
    """Test phrases by length: term hashes and the item of each."""

    by_length: dict[int, tuple[np.ndarray, np.ndarray]]
    items: list[str]

    @classmethod
    def of_items(cls, rows: Iterable, window: int = WINDOW) -> Phrases:
        """All runs of ``window`` words of every item, and shorter items whole; equal ones of an item once."""
        rows = list(rows)
        names = sorted({"" if i is None else str(i) for i, _ in rows})
        index = {x: k for k, x in enumerate(names)}
        held: dict[int, list] = {}
        for at, to, data, offsets in chunks(pa.array([t for _, t in rows], pa.large_string())):
            hashes, _, _, first = words(data, offsets, ALNUM_WORDS)
            owner = np.array([index["" if i is None else str(i)] for i, _ in rows[at:to]], np.int64)
            n = np.diff(first)
            for size in np.unique(np.minimum(n, window)).tolist():
                if size:
                    own = np.minimum(n, window) == size
                    runs = np.where(own, n - size + 1, 0)
                    row = np.repeat(np.arange(len(n)), runs)
                    start = first[:-1][row] + np.arange(len(row)) - np.repeat(np.cumsum(runs) - runs, runs)
                    held.setdefault(size, []).append((hashes[start[:, None] + np.arange(size)], owner[row]))
        out = {}
        for size, parts in held.items():
            both = np.concatenate([np.concatenate([t, o.astype(U)[:, None]], axis=1) for t, o in parts])
            both = both[np.lexsort(both.T)]
            fresh = np.ones(len(both), bool)
            fresh[1:] = (both[1:] != both[:-1]).any(axis=1)
            both = both[fresh]
            out[size] = (np.ascontiguousarray(both[:, :-1]), both[:, -1].astype(np.int64))
        return cls(out, names)


def build_index(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Write the index segments of all documents to the shared folder; no shuffle."""

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        serial = TaskContext.get().partitionId() << 32
        for batch in batches:
            ids, prints = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for at, to, data, offsets in chunks(batch.column(2), SEGMENT_BYTES):
                hashes, _, _, first = words(data, offsets, ALNUM_WORDS)
                yield pa.RecordBatch.from_pylist([Segment.of_words(ids[at:to], hashes, first).row(serial, prints[at:to])], schema)
                serial += 1

    binary = [(c, pa.binary()) for c in ("terms", "counts", "positions")]
    schema = pa.schema([("segment", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("prints", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("n_words", pa.int64()), ("n_terms", pa.int64()), *binary])
    body = F.col(text).cast("string")
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.xxhash64(body).alias("print"), body.alias("text"))
    return materialise(map_arrow(rows, segments, _SEGMENT), "phrase-index")


def search(index: DataFrame, phrases: Broadcast) -> DataFrame:
    """One row for each indexed document with a match: spans of the words inside a phrase, items found, items near."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = phrases.value
        for batch in batches:
            for number in range(batch.num_rows):
                row = batch.slice(number, 1).to_pylist()[0]
                segment = Segment.of_row(row)
                n = int(segment.first[-1])
                keyed = segment.keyed()
                edge = np.zeros(n + 1, np.int64)
                exact, close = [np.zeros((0, 2), np.int64)], [np.zeros((0, 2), np.int64)]
                for size, (terms, owners) in asked.by_length.items():
                    which, start = match(segment, keyed, terms)
                    np.add.at(edge, start, 1)
                    np.add.at(edge, start + size, -1)
                    exact.append(np.stack([segment.document(start), owners[which]], 1))
                    which, doc = near(segment, keyed, terms, reach_of(size))
                    close.append(np.stack([doc, owners[which]], 1))
                hit = np.cumsum(edge[:n]) > 0
                items: list[dict[int, list]] = [{}, {}]
                for k, pairs in enumerate((exact, close)):
                    for d, i in np.unique(np.concatenate(pairs), axis=0).tolist():
                        items[k].setdefault(d, []).append(asked.items[i])
                del keyed, edge
                trim()
                rows = sorted(items[0].keys() | items[1].keys())
                spans: list[list] = []
                for d in rows:
                    a, b = segment.first[d], segment.first[d + 1]
                    turn = np.flatnonzero(np.diff(hit[a:b].astype(np.int8), prepend=0, append=0))
                    spans.append([{"start": x, "end": y} for x, y in turn.reshape(-1, 2).tolist()])
                if rows:
                    yield pa.RecordBatch.from_pydict(
                        {
                            "segment": np.full(len(rows), row["segment"]),
                            "row": np.array(rows, np.int64),
                            "spans": pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))),
                            **{name: pa.array([sorted(items[k].get(d, [])) for d in rows], pa.list_(pa.string())) for k, name in enumerate(("items", "near"))},
                        }
                    )

    return map_arrow(index, find, _FOUND)


def item_blocks(benchmark: DataFrame, item_id: str = "item_id", text: str = "text", block_bytes: int = BLOCK_BYTES, window: int = WINDOW) -> Iterator[Phrases]:
    """The test set, read once item by item, as blocks of about ``block_bytes`` of text each."""
    held, size = [], 0
    for r in benchmark.select(F.col(item_id).alias("i"), F.col(text).alias("t")).toLocalIterator():
        held.append((r["i"], r["t"]))
        size += len((r["t"] or "").encode())
        if size >= block_bytes:
            yield Phrases.of_items(held, window)
            held, size = [], 0
    if held:
        yield Phrases.of_items(held, window)


def find_contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Exact ``window``-word matches, and near ones, of every test item in every document.

    One row for each document: ``doc_id, print`` (a hash of its text)``, n_words,
    n_hit, spans, items, near``. Spans are word ranges, end exclusive, maximal; ``near`` has the items one of
    whose phrases is found by proximity, exact ones included.
    """
    spark = docs.sparkSession
    index = build_index(docs)
    path = fresh_path(spark, "phrase-hits")
    spark.createDataFrame([], _FOUND).write.parquet(path)
    for phrases in item_blocks(benchmark, block_bytes=block_bytes, window=window):
        held = spark.sparkContext.broadcast(phrases)
        with small_batches(spark):
            search(index, held).write.mode("append").parquet(path)
        held.destroy()
    once = lambda c: F.sort_array(F.array_distinct(F.flatten(F.collect_list(c))))
    hits = spark.read.schema(_FOUND).parquet(path).groupBy("segment", "row").agg(F.sort_array(F.flatten(F.collect_list("spans"))).alias("raw"), once("items").alias("items"), once("near").alias("near"))
    grow = lambda acc, s: F.when(
        (F.size(acc) > 0) & (F.try_element_at(acc, F.lit(-1))["end"] >= s["start"]),
        F.concat(
            F.slice(acc, F.lit(1), F.greatest(F.size(acc) - 1, F.lit(0))),
            F.array(F.struct(F.try_element_at(acc, F.lit(-1))["start"].alias("start"), F.greatest(F.try_element_at(acc, F.lit(-1))["end"], s["end"]).alias("end"))),
        ),
    ).otherwise(F.concat(acc, F.array(s)))
    nothing = F.array().cast("array<struct<start:bigint,end:bigint>>")
    hits = hits.withColumn("spans", F.aggregate("raw", nothing, grow))
    rows = index.select("segment", F.posexplode(F.arrays_zip("doc_ids", "prints", "lengths")).alias("row", "d"))
    rows = rows.select("segment", F.col("row").cast("long").alias("row"), F.col("d.doc_ids").alias("doc_id"), F.col("d.prints").alias("print"), F.col("d.lengths").alias("n_words"))
    spans = F.coalesce("spans", nothing)
    n_hit = F.aggregate(spans, F.lit(0).cast("long"), lambda acc, s: acc + s["end"] - s["start"])
    few = lambda c: F.coalesce(c, F.array().cast("array<string>")).alias(c)
    return rows.join(hits, ["segment", "row"], "left").select("doc_id", "print", "n_words", n_hit.alias("n_hit"), spans.alias("spans"), few("items"), few("near"))


def proximity(index: DataFrame, terms: list[str], within: int) -> DataFrame:
    """Documents in which all ``terms`` occur inside some run of ``within`` words, in any order: the shortest such run."""
    data = pa.array([" ".join(terms)], pa.large_string())
    _, _, raw, offsets = next(chunks(data))
    wanted = np.unique(words(raw, offsets, ALNUM_WORDS)[0])

    def closest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                segment = Segment.of_row(row)
                rank, count = segment.lookup(wanted)
                if not len(wanted) or not count.all():
                    continue
                ends = np.cumsum(segment.counts, dtype=np.int64)
                lists = [segment.positions[ends[r] - c : ends[r]].astype(np.int64) for r, c in zip(rank, count, strict=True)]
                best: dict[int, int] = {}
                place = np.concatenate(lists)
                label = np.repeat(np.arange(len(lists)), [len(x) for x in lists])
                order = np.argsort(place, kind="stable")
                last = np.full(len(lists), -1)
                doc = segment.document(place[order])
                for p, k, d in zip(place[order].tolist(), label[order].tolist(), doc.tolist(), strict=True):
                    last[k] = p
                    low = int(last.min())
                    if low >= segment.first[d] and p - low < within:
                        best[d] = min(best.get(d, within + 1), p - low + 1)
                if best:
                    yield pa.RecordBatch.from_pydict({"doc_id": pa.array([segment.doc_ids[d] for d in best], pa.int64()), "width": pa.array(list(best.values()), pa.int64())})

    return map_arrow(index, closest, "doc_id long, width long")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without those that hold a test phrase; a row is known by its id and a hash of its text."""
    with scratch(docs.sparkSession):
        bad = keep(find_contamination(docs, benchmark).where("n_hit > 0").select(F.col("doc_id").alias("_bad"), F.col("print").alias("_print")).distinct(), "contaminated")
    bad = light(bad)
    same = docs["doc_id"].cast("long").eqNullSafe(bad["_bad"]) & (F.xxhash64(docs["text"].cast("string")) == bad["_print"])
    return docs.join(bad, same, "left_anti")


def op10_benchmark_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document against every item of the benchmark; ``n_near_items`` has those found by proximity."""
    found = find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"), F.size("near").cast("long").alias("n_near_items"))


def brute_force(docs: list[tuple], items: list[tuple], window: int = WINDOW) -> list[tuple]:
    """The same rows by plain Python, for small fixtures."""
    import re

    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    cut = lambda t: re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", (t or "").translate(lower))
    asked: dict[tuple, set] = {}
    for i, t in items:
        w = cut(t)
        size = min(window, len(w))
        for s in range(len(w) - size + 1 if size else 0):
            asked.setdefault(tuple(w[s : s + size]), set()).add("" if i is None else str(i))
    out = []
    for d, t in docs:
        w, hit, seen, close = cut(t), set(), set(), set()
        for size in {len(k) for k in asked}:
            for s in range(len(w) - size + 1):
                if own := asked.get(tuple(w[s : s + size])):
                    hit.update(range(s, s + size))
                    seen |= own
        for phrase, owners in asked.items():
            run = reach_of(len(phrase))
            if any(set(phrase) <= set(w[s : s + run]) for s in range(len(w))):
                close |= owners
        out.append((d, len(w), len(hit), len(seen), hashlib.sha256(",".join(sorted(seen)).encode()).hexdigest(), bool(hit), len(close)))
    return out


QUERIES = {"op10_benchmark_phrases": op10_benchmark_phrases}
ORACLES: dict = {}
