"""Exact Jaccard join of shingle sets by universe partitioning.

Two sets whose Jaccard similarity reaches the threshold differ in at most H
elements, where H follows from their sizes. Sets are cut by size into bands
so that a partner lies in the same or the next band. For each band, the
universe is hashed into segments; a segment is asked to agree exactly (worth
one difference) or up to one deletion on either side (worth two), and the
worths add up to H + 1, so by the pigeonhole principle a similar pair agrees
in some segment as asked. How many segments of which sort a band gets is
decided by a cost model over the sets counted in it. Candidates are verified
exactly on the whole sets.

Identical sets are one node from the start, and candidate groups are stars to
their least node, not all pairs. Star links are verified, components formed,
and nodes of different components that still share a signature are compared
where they share one of their rarest shingles too (see ``joining``): components
equal those of the full link graph.

Nodes are 64-bit fingerprints of sets. A row is known by its document id and a
hash of its text, so rows that share an id, or have none, are told apart.
Defined cases: a null or empty text has no shingle and is linked with nothing;
fewer words than a shingle make one shingle; repeated rows share a component; a
null document id never names a component unless the whole component has none;
empty tables give empty results; extra columns are ignored; a very long text
is one chunk of its own and takes about 100 bytes of a worker for each of its
bytes.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.llm.joining import linked_components, meet, one_each, parity_sketch, sides
from progression.llm.kernel import SPACE_WORDS, U, chunks, combine, grams, mix, trim, views, words
from progression.llm.shared import keep, light, map_arrow, materialise, scratch, table

SHINGLE = 3
#: Similarity 100 * common >= PERCENT * union.
PERCENT = 90
#: Weight of a signature that has a false partner against one more signature row in the cost model.
PAIR_COST = 2.0
#: Share of its shingles that a set is taken to have in common with an unrelated one of its band.
COMMON = 0.05
_LOW = U(0xFFFFFFFF)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int = SHINGLE) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each row."""
    hashes, _, _, first = words(data, offsets, SPACE_WORDS)
    runs, bounds = grams(hashes, first, size)
    out = []
    for k, n in enumerate(np.diff(first).tolist()):
        if n >= size:
            out.append(np.unique(runs[bounds[k] : bounds[k + 1]]))
        elif n:
            out.append(combine(*hashes[first[k] : first[k] + n].reshape(-1, 1), np.array([n], U)))
        else:
            out.append(hashes[:0])
    return out


def fingerprint(own: np.ndarray) -> int:
    """A signed 64-bit fingerprint of a set."""
    n = U(len(own))
    return int(combine(np.array([mix(own).sum(dtype=U)]), np.array([np.bitwise_xor.reduce(own)]), np.array([n]))[0].astype(np.int64))


class Bands:
    """Size bands and the segments that each band pair gets."""

    def __init__(self, percent: int = PERCENT, counts: dict[int, int] | None = None, largest: int = 1):
        self.percent = percent
        self.low, self.high = [1], []
        while True:
            self.high.append(max(self.low[-1], self.low[-1] * 100 // percent))
            if self.high[-1] >= largest:
                break
            self.low.append(self.high[-1] + 1)
        self.edges = np.array(self.low)
        counts = counts or {}
        self.plan = [self._allocate(k, counts.get(k, 0) + counts.get(k + 1, 0)) for k in range(len(self.low))]
        self.exact, self.loose, self.spare = np.array(self.plan).T

    def of(self, n: np.ndarray) -> np.ndarray:
        """The band of each set size."""
        return np.searchsorted(self.edges, n, "right") - 1

    def differences(self, band: int) -> int:
        """The most elements in which a similar pair differs whose smaller set lies in the band."""
        return (100 - self.percent) * (self.high[band] + self.partner(band)) // (100 + self.percent)

    def partner(self, band: int) -> int:
        """The largest partner of a set in the band."""
        return self.high[band] * 100 // self.percent

    def _allocate(self, band: int, sets: int) -> tuple[int, int, int]:
        """Segments asked to agree exactly, those up to one deletion, and how many may be empty, at least cost.

        Cost is signature rows plus those with a false partner, weighted; as
        groups are compared as stars, more partners cost no more. Two sets that
        are both empty in a segment agree there, which says nothing; so some
        segments more are cut than the differences ask for, and a set with no
        more empty ones than that leaves them out (see ``signatures``). Two
        unrelated sets then agree on an exact segment of mean size s when all
        they have there is common, on a loose one also when nearly empty.
        """
        need, size = self.differences(band) + 1, (self.low[band] + self.high[band]) / 2
        best = None
        for loose in sorted({need // 2 * k // 8 for k in range(9)}):
            exact = need - 2 * loose
            empty = exact * math.exp(-size / (exact + loose))
            spare = math.ceil(empty + 3 * math.sqrt(empty)) if empty > 1e-3 else 0
            s = size / (exact + spare + loose)
            rows = exact + spare + loose * (1 + s)
            partner = lambda p: 1 - math.exp(-min(700.0, sets * p * math.exp(-2 * s)))  # noqa: E731, B023
            false = (exact + spare) * partner(s * COMMON) + loose * (1 + s) * partner((1 + s) ** 2)
            cost = rows + PAIR_COST * false
            if best is None or cost < best[0]:
                best = (cost, exact + spare, loose, spare)
        return best[1:]

    def signatures(self, sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Signatures of all sets and the index of the set that each belongs to."""
        n = np.array([len(s) for s in sets])
        some = np.flatnonzero(n)
        if not len(some):
            return np.zeros(0, U), np.zeros(0, np.int64)
        flat = np.concatenate([sets[k] for k in some])
        band = self.of(n[some])
        out, owner = [], []
        for shift in (0, 1):
            group = band - shift
            ok = group >= 0
            if shift:
                ok &= n[some] <= np.array([self.partner(k) for k in range(len(self.low))])[np.maximum(group, 0)]
            which = np.flatnonzero(ok)
            if not len(which):
                continue
            m = (self.exact + self.loose)[group[which]]
            base = np.concatenate([[0], np.cumsum(m)])
            size = n[some][which]
            keep = np.repeat(ok, n[some])
            own = flat[keep]
            turn = np.repeat(np.arange(len(which)), size)
            seg = (mix(own ^ U(0x5851F42D4C957F2D)) >> U(16)) % m.astype(U)[turn]
            slot = base[turn] + seg.astype(np.int64)
            value = mix(own + U(0x14057B7EF767814F))
            total = np.bincount(slot, (value & _LOW).astype(float), base[-1]).astype(U) + (np.bincount(slot, (value >> U(32)).astype(float), base[-1]).astype(U) << U(32))
            holder = np.repeat(np.arange(len(which)), m)
            local = (np.arange(base[-1]) - base[holder]).astype(U)
            tag = (group[which][holder].astype(U) << U(32)) | local
            loose = self.loose[group[which]]
            bare = (np.bincount(slot, minlength=base[-1]) == 0) & (local >= loose[holder].astype(U))
            bare &= (np.bincount(holder, bare, len(which)) <= self.spare[group[which]])[holder]
            out.append(combine(total[~bare], tag[~bare]))
            owner.append(some[which][holder[~bare]])
            if loose.any():
                cut = seg.astype(np.int64) < loose[turn]
                out.append(combine(total[slot[cut]] - value[cut], tag[slot[cut]]))
                owner.append(some[which][turn[cut]])
        return np.concatenate(out), np.concatenate(owner)


def keyed(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, print, text`` of every row: ``print`` is a hash of the text that tells rows of one id apart."""
    body = F.col(text).cast("string")
    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.xxhash64(body).alias("print"), body.alias("text"))


def described(docs: DataFrame, size: int = SHINGLE, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, print, n_shingles, node``: one pass; node is null for an empty set."""

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, to, data, offsets in chunks(batch.column(2)):
                sets = shingle_sets(data, offsets, size)
                node = pa.array([fingerprint(s) if len(s) else None for s in sets], pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0)[at:to], batch.column(1)[at:to], pa.array([len(s) for s in sets], pa.int64()), node], names=["doc_id", "print", "n_shingles", "node"])

    return map_arrow(keyed(docs, doc_id, text), describe, "doc_id long, print long, n_shingles long, node long")


def band_counts(nodes: DataFrame, percent: int) -> Bands:
    """Count the distinct sets of each band (a few hundred rows at most reach the driver)."""
    largest = nodes.agg(F.max("n_shingles")).first()[0] or 1
    plain = Bands(percent, None, largest)
    band = F.size(F.filter(F.array(*[F.lit(int(x)) for x in plain.low]), lambda e: e <= F.col("n_shingles"))) - 1
    rows = nodes.where("node IS NOT NULL").select("node", band.alias("band")).distinct().groupBy("band").count().collect()
    return Bands(percent, {r["band"]: r["count"] for r in rows}, largest)


def shared_signatures(docs: DataFrame, bands: Bands, size: int = SHINGLE, text: str = "text") -> DataFrame:
    """``sig, node`` of all signatures that several nodes have."""

    def signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for batch in batches:
            for _, _, data, offsets in chunks(batch.column(0)):
                sets = shingle_sets(data, offsets, size)
                sig, owner = bands.signatures(sets)
                yield sig, np.array([fingerprint(s) if len(s) else 0 for s in sets], np.int64)[owner]

    return meet(docs.select(F.col(text).alias("text")), signatures)


def set_table(docs: DataFrame, wanted: DataFrame, size: int = SHINGLE, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``node, size, sketch, members``: the packed sets of the nodes in ``wanted`` (``doc_id, print, node``: a row that has each)."""
    pick = light(materialise(wanted.select(F.col("doc_id").alias("_doc"), F.col("print").alias("_print"), F.col("node").alias("_node")), "wanted"))
    texts = keyed(docs, doc_id, text)
    texts = texts.join(pick, (texts["print"] == F.col("_print")) & texts["doc_id"].eqNullSafe(F.col("_doc"))).select("_node", "text")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, _, data, offsets in chunks(batch.column(1)):
                nodes, blobs, sizes, sketches = [], [], [], []
                for k, own in enumerate(shingle_sets(data, offsets, size)):
                    node = batch.column(0)[at + k].as_py()
                    if len(own) and fingerprint(own) == node:
                        nodes.append(node)
                        blobs.append(own.tobytes())
                        sizes.append(len(own))
                        sketches.append(parity_sketch(own))
                columns = [pa.array(nodes, pa.int64()), pa.array(sizes, pa.int64()), pa.array(sketches, pa.list_(pa.int64())), pa.array(blobs, pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, names=["node", "size", "sketch", "members"])

    found = map_arrow(texts, pack, "node long, size long, sketch array<long>, members binary")
    return one_each(found, "sets")


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets reach the similarity."""
    if min(len(a), len(b)) * 100 < percent * max(len(a), len(b)):
        return False
    if len(a) > len(b):
        a, b = b, a
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    common = int((b[at] == a).sum())
    return 100 * common >= percent * (len(a) + len(b) - common)


def verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (``a, b``) whose sets are similar."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = pa.array([similar(a, b, percent) for a, b in zip(views(batch.column(2), U), views(batch.column(3), U), strict=True)], pa.bool_())
            kept = batch.select(["a", "b"]).filter(ok)
            trim()
            yield pa.RecordBatch.from_arrays([kept.column(0), kept.column(1)], names=["a", "b"])

    return map_arrow(sides(pairs, sets, "members"), check, "a long, b long")


def link_components(docs: DataFrame, nodes: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """``node, root`` of all nodes that are linked with another one."""
    groups = shared_signatures(docs, band_counts(nodes, percent), size)
    first = F.struct(F.col("doc_id").isNull().alias("lost"), "doc_id", "print")
    holders = nodes.where("node IS NOT NULL").groupBy("node").agg(F.min(first).alias("at")).select("node", "at.doc_id", "at.print")
    sets = set_table(docs, holders.join(groups.select("node").distinct(), "node"), size)

    def read(blob: bytes) -> tuple[np.ndarray, int]:
        """Shingles of a set; linked ones share one of the first ``size - ceil(share * size) + 1``."""
        own = np.frombuffer(blob, np.int64)
        return own, len(own) - -(-percent * len(own) // 100) + 1

    overlap = lambda a, b: f"({percent} * ({a} + {b}) / {100 + percent}.0)"
    return linked_components(groups, sets.select("node", "size", "sketch"), lambda pairs: verify(pairs, sets, percent), sets.select("node", "members"), read, overlap)


def rooted_rows(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """``doc_id, print, n_shingles, node, root`` of every row; node and root are null for an empty set."""
    nodes = materialise(described(docs, size), "nodes")
    with scratch(docs.sparkSession):
        roots = keep(link_components(docs, nodes, size, percent), "roots")
    return nodes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))


def similarity_components(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """``doc_id, n_shingles, node, component_id`` of every row."""
    rooted = rooted_rows(docs, size, percent)
    least = rooted.where("root IS NOT NULL").groupBy("root").agg(F.min("doc_id").alias("least"))
    return rooted.join(least, "root", "left").select("doc_id", "n_shingles", "node", F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("least")).alias("component_id"))


def drop_similar(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one row of each component: that of the smallest id (no id comes last; ties by a hash of the text).

    Rows without shingles all stay. Of several rows with this id and text, one stays.
    """
    rows = materialise(rooted_rows(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")), size, percent).where("root IS NOT NULL").select("root", "doc_id", "print"), "rooted")
    place = F.struct(F.col("doc_id").isNull().alias("lost"), "doc_id", "print")
    first = rows.groupBy("root").agg(F.min(place).alias("first"))
    placed = rows.groupBy("root", "doc_id", "print").agg(F.count("*").alias("n")).join(first, "root").withColumn("stays", place == F.col("first"))
    pick = materialise(placed.select(F.col("doc_id").alias("_id"), F.col("print").alias("_print"), "stays", "n").where("NOT stays OR n > 1"), "placed")
    gone, repeats = light(pick.where("NOT stays").select("_id", "_print")), pick.where("stays").select("_id", "_print")
    mark = F.xxhash64(docs[text].cast("string"))
    known = lambda side: (mark == side["_print"]) & docs[doc_id].cast("long").eqNullSafe(side["_id"])
    kept = docs.join(gone, known(gone), "left_anti")
    if repeats.isEmpty():
        return kept
    again = docs.join(repeats, known(repeats), "left_semi").withColumn("_print", mark)
    return kept.join(repeats, known(repeats), "left_anti").unionByName(again.dropDuplicates([doc_id, "_print"]).select(*docs.columns))


def op8_jaccard_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of all documents at 0.9 over three-word shingles."""
    return similarity_components(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def components_sql(size: int = SHINGLE, percent: int = PERCENT) -> str:
    """The same components in DuckDB SQL: all pairs that share a shingle, and everything that their links reach."""
    return f"""
WITH RECURSIVE d AS (SELECT row_number() OVER () AS rid, doc_id, [x FOR x IN string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+') IF x <> ''] AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT rid, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {size} THEN [array_to_string(w, ' ')] ELSE [array_to_string(w[i:i + {size - 1}], ' ') FOR i IN range(1, len(w) - {size - 2})] END) AS shingle FROM d),
n AS MATERIALIZED (SELECT rid, count(*) AS n FROM s GROUP BY rid),
c AS (SELECT a.rid AS x, b.rid AS y, count(*) AS both_have FROM s a JOIN s b ON a.shingle = b.shingle AND a.rid < b.rid GROUP BY ALL),
l AS MATERIALIZED (SELECT x, y FROM c JOIN n p ON p.rid = x JOIN n q ON q.rid = y WHERE 100 * both_have >= {percent} * (p.n + q.n - both_have)),
e AS MATERIALIZED (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT rid AS a, rid AS b FROM n UNION SELECT r.a, e.y FROM r JOIN e ON e.x = r.b),
m AS (SELECT r.a AS rid, min(d.doc_id) AS component_id FROM r JOIN d ON d.rid = r.b GROUP BY r.a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, CASE WHEN n.n IS NULL THEN d.doc_id ELSE m.component_id END AS component_id FROM d LEFT JOIN n USING (rid) LEFT JOIN m USING (rid)
"""


QUERIES = {"op8_jaccard_components": op8_jaccard_components}
ORACLES = {"op8_jaccard_components": components_sql()}
