"""Exact similarity joins over signatures: meeting of nodes, verification rounds, components.

A join hands in, for each node (a distinct text or set), signatures such that
any two linked nodes have one in common. Nodes that share a signature form a
group. Groups are compared as stars, never as all pairs; verified links make
components. What still spans several components is signed anew, by the rarest
tokens of its nodes, and only nodes of different components that share one of
those and whose sketches allow a link are compared, so no link between
components is lost.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.llm.components import components
from progression.llm.kernel import U, gaps, mix, pack, trim, ungaps, unpack
from progression.llm.shared import keep, light, materialise, parts_for, scratch

#: Signatures that a task gathers before it sends them on.
FLUSH = 1 << 18
#: Rounds of stars before nodes are signed anew; more or fewer change the work, not the links.
STAR_ROUNDS = 2
#: Groups of up to this many nodes are compared pair by pair in the last round, as that is cheaper than to sign their nodes anew; any number gives the same links.
PAIRWISE = 8
#: Bits of a signature that are sent; the role is the lowest. Chance agreements of the rest are verified away.
_SENT = U(0xFFFFFFFFFFFF0001)
#: The same where signatures have roles: there are several times as many of them, so fewer bits of each, and more at a time.
_SENT_ROLES = U(0xFFFFFFFFFF000001)
_UNSENT = U(24)
FLUSH_ROLES = 1 << 20
#: Input bytes for each hash range of signatures, at least.
RANGE_BYTES = 16 << 20
#: Bytes of nodes' tokens in each block of those that are signed anew, at least.
BLOCK_BYTES = 4 << 20
#: Least words of 64 bits in a parity sketch.
SKETCH_WORDS = 8
_ROLE = U(1)


def _grouped(sig: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entries sorted by signature (role bit last), repeated ones taken out, and where a new signature begins."""
    order = np.argsort(sig)
    sig, node = sig[order], node[order]
    key = sig >> _ROLE
    lead = np.ones(len(sig), bool)
    lead[1:] = key[1:] != key[:-1]
    many = ~lead
    many[:-1] |= ~lead[1:]
    at = np.flatnonzero(many)
    if len(at):
        # Only entries that share a signature need their nodes in order.
        by = np.lexsort((sig[at], node[at], key[at]))
        sig[at], node[at] = sig[at][by], node[at][by]
        twin = np.zeros(len(sig), bool)
        twin[1:] = (sig[1:] == sig[:-1]) & (node[1:] == node[:-1])
        sig, node = sig[~twin], node[~twin]
        key = sig >> _ROLE
        lead = np.ones(len(sig), bool)
        lead[1:] = key[1:] != key[:-1]
    return sig, node, lead


def _crowded(sig: np.ndarray, node: np.ndarray, lead: np.ndarray) -> np.ndarray:
    """Entries whose signature several nodes have."""
    starts = np.flatnonzero(lead)
    if not len(starts):
        return np.zeros(0, bool)
    size = np.diff(np.append(starts, len(sig)))
    return np.repeat(np.minimum.reduceat(node, starts) != np.maximum.reduceat(node, starts), size)


def _entry(part: int, sig: np.ndarray, node: np.ndarray, tight: bool = False) -> tuple:
    """Sorted signatures as differences, nodes by their place, packed if ``tight``, in a list of those that occur."""
    names, places = np.unique(node, return_inverse=True)
    places = places.astype(_place_kind(len(names)))
    # The role next to the bits that are sent: an unlike role then takes a bit of a difference, not one of each byte.
    keys = sig >> _UNSENT << _ROLE | sig & _ROLE if tight else sig
    return part, len(sig), gaps(keys), names.tobytes(), pack(places) if tight else places.tobytes()


def _read_entry(n: int, sigs: bytes, names: bytes, places: bytes, tight: bool = False) -> tuple[np.ndarray, np.ndarray]:
    kind = _place_kind(len(names) // 8)
    keys = ungaps(sigs, n)
    return keys >> _ROLE << _UNSENT | keys & _ROLE if tight else keys, np.frombuffer(names, np.int64)[unpack(places, kind, n) if tight else np.frombuffer(places, kind)]


def _place_kind(names: int) -> type:
    return np.uint16 if names <= 1 << 16 else np.uint32


def meet(docs: DataFrame, signatures: Callable[[Iterator[pa.RecordBatch]], Iterator[tuple[np.ndarray, ...]]], roles: bool = False, near: Callable[[str, str], str] | None = None, more: DataFrame | None = None) -> DataFrame:
    """``sig, node`` of all signatures that several nodes have.

    ``signatures`` turns a task's batches into arrays of signatures and nodes;
    with ``roles``, the lowest bit of a signature is 0 for an index entry and
    1 for a probe, and only groups with an index entry count. A task passes
    groups that it sees itself straight on, and sends one entry of each role
    for every signature, packed by hash range, to meet other tasks' entries:
    a range holds at most two entries for each task and signature.

    With ``near``, SQL for whether nodes of two sizes may be linked, ``signatures``
    gives the nodes' sizes too, and groups with roles are parted by size and
    have the column ``size`` (see ``parted``); ``more`` has further entries
    (``sig, node, role, size``), found in another way.
    """
    sent_bits, full = (_SENT_ROLES, FLUSH_ROLES) if roles else (_SENT, FLUSH)
    ranges = parts_for(docs.sparkSession, 2, docs, RANGE_BYTES)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        serial = -1 - TaskContext.get().partitionId()
        held: list[tuple[np.ndarray, ...]] = []

        def flush() -> pa.RecordBatch:
            sig, node, lead = _grouped(*(np.concatenate([h[k] for h in held]) for k in (0, 1)))
            if near:
                known, at = np.unique(np.concatenate([h[1] for h in held]), return_index=True)
                size = np.concatenate([h[2] for h in held]).astype(np.uint32)[at]
            sizes = lambda names: pack(size[np.searchsorted(known, np.frombuffer(names, np.int64))]) if near else b""
            crowd = _crowded(sig, node, lead)
            rows = [_entry(serial, sig[crowd], node[crowd], roles)] if crowd.any() else []
            # Of a group, the first entry of each role goes on; the group itself is passed on whole.
            run = np.cumsum(lead) - 1
            role = (sig & _ROLE).astype(np.int64) if roles else np.zeros(len(sig), np.int64)
            lone = np.ones(len(sig), bool)
            if not lead.all():
                tag = run * 2 + role
                by = np.argsort(tag, kind="stable")
                first = np.ones(len(by), bool)
                first[1:] = tag[by][1:] != tag[by][:-1]
                lone = np.zeros(len(sig), bool)
                lone[by[first]] = True
            s, d = sig[lone], node[lone]
            cuts = np.searchsorted((s >> U(32)) * U(ranges) >> U(32), np.arange(ranges + 1))
            rows += [_entry(k, s[a:b], d[a:b], roles) for k, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)) if b > a]
            rows = [(*r, sizes(r[3])) for r in rows]
            kinds = (pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=["part", "n", "sigs", "names", "places", "sizes"])

        total = 0
        for sig, *of in signatures(batches):
            if len(sig):
                held.append((sig & sent_bits, *of))
                total += len(sig)
            if total >= full:
                yield flush()
                held, total = [], 0
        if held:
            yield flush()

    def gather(pdf: pd.DataFrame) -> pd.DataFrame:
        sig, node = (np.concatenate(x) for x in zip(*(_read_entry(*r, roles) for r in zip(pdf.n, pdf.sigs, pdf["names"], pdf.places, strict=True)), strict=True))
        if pdf.part.iloc[0] >= 0:
            sig, node, lead = _grouped(sig, node)
            crowd = _crowded(sig, node, lead)
            sig, node = sig[crowd], node[crowd]
        size = np.zeros(len(node), np.int64)
        if near:
            known, at = np.unique(np.concatenate([np.frombuffer(x, np.int64) for x in pdf["names"]]), return_index=True)
            size = np.concatenate([unpack(x, np.uint32, len(y) // 8) for x, y in zip(pdf.sizes, pdf["names"], strict=True)])[at][np.searchsorted(known, node)].astype(np.int64)
        trim()
        return pd.DataFrame({"sig": (sig >> _ROLE).astype(np.int64), "node": node, "role": (sig & _ROLE).astype(np.int64), "size": size})

    ship(docs.sparkSession)
    sent = docs.mapInArrow(emit, "part long, n long, sigs binary, names binary, places binary, sizes binary")
    met = sent.groupBy("part").applyInPandas(gather, "sig long, node long, role long, size long")
    if not roles:
        return materialise(met.select("sig", "node"), "signatures")
    with scratch(docs.sparkSession):
        met = materialise(met.select("sig", "node", F.col("role").cast("boolean").alias("role"), *[F.col("size").cast("int").alias("size")] * bool(near)), "entries")
        if near:
            return keep(parted(met.unionByName(more) if more else met, near), "signatures")
        indexed = met.groupBy("sig").agg(F.min("role").alias("role")).where("NOT role").select("sig")
        return keep(met.select("sig", "node").join(indexed, "sig", "left_semi"), "signatures")


def parted(rows: DataFrame, near: Callable[[str, str], str]) -> DataFrame:
    """``sig, node, size``: groups (``sig, node, role, size``) cut wherever two sizes that follow each other are not near; parts of one node or without an index entry go, and of parts with the same nodes one stays.

    What ``near`` allows must not shrink as sizes grow, so nodes on either side of a cut are not linked.
    """
    rows = rows.withColumn("_last", F.lag("size").over(Window.partitionBy("sig").orderBy("size")))
    rows = rows.withColumn("_cut", F.expr(f"if(_last IS NULL OR {near('_last', 'size')}, 0, 1)"))
    rows = rows.withColumn("_part", F.sum("_cut").over(Window.partitionBy("sig").orderBy("size").rowsBetween(Window.unboundedPreceding, 0)))
    whole = Window.partitionBy("sig", "_part")
    # Sums of 40 bits each, which cannot overflow. Should two parts agree by chance, they are one group with the nodes of both.
    sums = [F.sum(F.xxhash64("node", F.lit(k)).bitwiseAND(F.lit((1 << 40) - 1))).over(whole) for k in (1, 2)]
    rows = rows.withColumns({"_probe": F.min("role").over(whole), "_first": F.min("node").over(whole), "_other": F.max("node").over(whole), "_one": sums[0], "_two": sums[1]})
    return rows.where("NOT _probe AND _first <> _other").select(F.xxhash64("_first", "_other", "_one", "_two").alias("sig"), "node", "size").distinct()


def parity_sketch(own: np.ndarray) -> np.ndarray:
    """One bit for each hash bucket, whether an odd number of tokens fall there: two sets differ in at least as many tokens as bits.

    There are about two buckets for each token, a power of two of words.
    """
    words = max(SKETCH_WORDS, 1 << max(0, (len(own) - 1) // 32).bit_length())
    odd = np.bincount((own.view(U) >> U(20)) % U(64 * words), minlength=64 * words) & 1
    return np.packbits(odd.astype(bool), bitorder="little").view(np.int64)


def apart(one: str, two: str) -> str:
    """SQL for the number of bits in which two sketches differ; one of twice the other's length is folded first."""
    words = f"least(size({one}), size({two}))"
    fold = lambda s: f"if(size({s}) > {words}, zip_with(slice({s}, 1, {words}), slice({s}, {words} + 1, {words}), (x, y) -> x ^ y), {s})"
    return f"aggregate(zip_with({fold(one)}, {fold(two)}, (x, y) -> bit_count(x ^ y)), 0, (n, x) -> n + x)"


def rarest(blobs: DataFrame, read: Callable[[bytes], tuple[np.ndarray, int]]) -> DataFrame:
    """``node, sigs, places``: the rarest tokens of nodes (``node, blob``) that other nodes have too, and their places in the common order.

    ``read`` gives a blob's tokens and how many of them, from the front of
    whatever common order, linked nodes share at least one of. The order is by
    the number of nodes that have a token. Blocks of nodes send each token once
    to its hash range, which adds up and answers; a token that no other node
    has only uses up a place.
    """
    spark = blobs.sparkSession
    ranges, blocks = parts_for(spark, 2, blobs, RANGE_BYTES), parts_for(spark, 1, blobs, BLOCK_BYTES)
    names = ["node", "blob"]
    held = blobs.toDF(*names).withColumn("block", F.pmod(F.xxhash64("node"), F.lit(blocks)))

    def distinct(pdf: pd.DataFrame) -> tuple[list[tuple[np.ndarray, int]], np.ndarray, np.ndarray]:
        sets = [read(x) for x in pdf.blob]
        keys, counts = np.unique(np.concatenate([t for t, _ in sets]).view(U), return_counts=True)
        return sets, keys, counts

    def ask(pdf: pd.DataFrame) -> pd.DataFrame:
        _, keys, counts = distinct(pdf)
        cuts = np.searchsorted((keys >> U(32)) * U(ranges) >> U(32), np.arange(ranges + 1))
        rows = [(k, pdf.block.iloc[0], b - a, gaps(keys[a:b]), pack(counts[a:b].astype(np.uint32))) for k, (a, b) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)) if b > a]
        trim()
        return pd.DataFrame(rows, columns=["part", "block", "n", "keys", "counts"])

    def choose(pdf: pd.DataFrame, replies: pd.DataFrame) -> pd.DataFrame:
        sets, keys, _ = distinct(pdf)
        replies = replies.sort_values("part")
        often = np.concatenate([np.zeros(0, np.uint64), *(unpack(t, np.uint64, n) for t, n in zip(replies.totals, replies.n, strict=True))])
        sigs, places = [], []
        for own, most in sets:
            seen = often[np.searchsorted(keys, own.view(U))]
            front = np.lexsort((own, seen))[:most]
            shared = seen[front] > 1
            sigs.append(((mix(own.view(U)[front[shared]]) & _SENT) >> _ROLE).astype(np.int64))
            places.append(np.flatnonzero(shared).astype(np.int32) + 1)
        trim()
        return pd.DataFrame({"node": pdf.node, "sigs": sigs, "places": places})

    ship(spark)
    replies = answer(held.groupBy("block").applyInPandas(ask, "part long, block long, n long, keys binary, counts binary"))
    return held.groupBy("block").cogroup(replies.groupBy("block")).applyInPandas(choose, "node long, sigs array<long>, places array<int>")


def answer(asked: DataFrame) -> DataFrame:
    """``part, block, n, totals``: sums, over all blocks, of the counts of the keys that each block asks for, in the order asked."""

    def total(pdf: pd.DataFrame) -> pd.DataFrame:
        keys = np.concatenate([ungaps(k, n) for k, n in zip(pdf["keys"], pdf.n, strict=True)])
        counts = np.concatenate([unpack(c, np.uint32, n) for c, n in zip(pdf.counts, pdf.n, strict=True)])
        order = np.argsort(keys)
        fresh = np.ones(len(keys), bool)
        fresh[1:] = keys[order][1:] != keys[order][:-1]
        sums = np.add.reduceat(counts[order].astype(np.int64), np.flatnonzero(fresh))
        out = np.empty(len(keys), np.int64)
        out[order] = sums[np.cumsum(fresh) - 1]
        parts = np.split(out, np.cumsum(pdf.n.to_numpy())[:-1])
        del keys, counts, order, fresh, sums
        trim()
        return pd.DataFrame({"part": pdf.part, "block": pdf.block, "n": pdf.n, "totals": [pack(x.astype(np.uint64)) for x in parts]})

    return asked.groupBy("part").applyInPandas(total, "part long, block long, n long, totals binary")


def rare_pairs(placed: DataFrame, blobs: DataFrame, read: Callable[[bytes], tuple[np.ndarray, int]], sketches: DataFrame, overlap: Callable[[str, str], str], near: Callable[[str, str], str] | None = None) -> DataFrame:
    """Pairs of nodes (``a, b``) of different roots that share one of their rarest tokens.

    What a pair has left from its first shared token on must reach ``overlap``,
    and its sketches must not differ in more bits than that allows.
    """
    signed = materialise(rarest(blobs, read), "rarest")

    def signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        for batch in batches:
            sigs = batch.column(1)
            size = np.diff(np.asarray(sigs.offsets))
            yield np.asarray(sigs.flatten()).view(U) << _ROLE, np.repeat(np.asarray(batch.column(0)), size)

    groups = meet(signed.select("node", "sigs"), signatures)
    close = near("size", "size_2") if near else "true"
    known = placed.join(signed, "node").join(sketches.select("node", "size", "sketch"), "node")
    one = groups.join(known, "node").select("sig", "node", "root", "size", "sketch", F.element_at("places", F.array_position("sigs", F.col("sig")).cast("int")).alias("at"))
    one = materialise(one, "rare")
    two = one.select("sig", *[F.col(c).alias(f"{c}_2") for c in ("node", "root", "size", "at", "sketch")])
    least = overlap("size", "size_2")
    pairs = one.join(two, "sig").where(f"node < node_2 AND root <> root_2 AND {close} AND 1 + least(size - at, size_2 - at_2) >= {least} AND {apart('sketch', 'sketch_2')} <= size + size_2 - 2 * {least}")
    return pairs.select(F.col("node").alias("a"), F.col("node_2").alias("b"))


def plausible(pairs: DataFrame, sketches: DataFrame, overlap: Callable[[str, str], str]) -> DataFrame:
    """Pairs (``a, b``) whose sketches do not rule a link out; only a few words a node are joined."""
    side = lambda x: sketches.select(F.col("node").alias(x), F.col("size").alias(f"size_{x}"), F.col("sketch").alias(f"sketch_{x}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b")
    return both.where(f"least(size_a, size_b) >= {overlap('size_a', 'size_b')} AND {apart('sketch_a', 'sketch_b')} <= size_a + size_b - 2 * {overlap('size_a', 'size_b')}").select("a", "b")


def sides(pairs: DataFrame, table: DataFrame, column: str) -> DataFrame:
    """``a, b, x, y``: pairs with ``column`` of either node. Of ``table`` (``node, ..``) only the rows in question are shuffled."""
    nodes = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    asked = table.select("node", column).join(light(nodes), "node", "left_semi")
    left = asked.select(F.col("node").alias("a"), F.col(column).alias("x"))
    right = asked.select(F.col("node").alias("b"), F.col(column).alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y")


def one_each(found: DataFrame, tag: str) -> DataFrame:
    """Write ``found`` with one row for each node; only where nodes repeat, as with repeated ids, are whole rows shuffled."""
    held = materialise(found, tag)
    total = held.agg(F.count("*").alias("n"), F.count_distinct("node").alias("d")).first()
    return held if total["n"] == total["d"] else materialise(held.dropDuplicates(["node"]), tag)


def _spanning(placed: DataFrame, once: bool, **of: Column) -> DataFrame:
    """Rows of the groups that span several roots, with what ``of`` says of each group. With ``once`` rows are shuffled once and ordered, not counted first and then joined: where there are many groups of a few rows, their counts are wider than the rows."""
    every = {"_r0": F.min("root"), "_r1": F.max("root"), **of}
    if once:
        rows = placed.withColumns({k: x.over(Window.partitionBy("sig")) for k, x in every.items()}).where("_r0 <> _r1")
    else:
        rows = placed.join(placed.groupBy("sig").agg(*[x.alias(k) for k, x in every.items()]).where("_r0 <> _r1"), "sig")
    return rows.drop("_r0", "_r1")


def linked_components(groups: DataFrame, sketches: DataFrame, verify: Callable[[DataFrame], DataFrame], blobs: DataFrame, read: Callable[[bytes], tuple[np.ndarray, int]], overlap: Callable[[str, str], str], stars: int = STAR_ROUNDS, near: Callable[[str, str], str] | None = None) -> DataFrame:
    """``node, root`` of all nodes with a link.

    ``sketches`` has ``node, size, sketch``; ``overlap`` gives SQL for the
    least number of tokens that linked nodes of two sizes share; ``verify``
    keeps the linked ones of pairs (``a, b``); ``blobs`` (``node, blob``) holds
    the nodes' tokens, see ``rarest``. Star rounds compare, in each group
    that still spans several components, all nodes of other components with one
    hub, another one each time. In groups that span components after that, all
    nodes of different components are compared that share a rarest token; where
    a group is so small that all its pairs are fewer rows, all of them. With
    ``near`` (SQL for whether nodes of two sizes may be linked), ``groups`` has
    the nodes' ``size``, and other pairs are not looked at.
    """
    spark = groups.sparkSession
    size = ["size"] if near else []
    close = lambda a, b: near(a, b) if near else "true"
    label = groups.select("node", F.col("node").alias("root")).limit(0)
    links = tried = None
    for turn in range(stars + 1):
        placed = groups.join(light(label) if near else label, "node", "left").select("sig", "node", F.coalesce("root", "node").alias("root"), *size) if turn else groups.select("sig", "node", F.col("node").alias("root"), *size)
        if turn < stars:
            hub = F.min_by(F.struct("node", "root", *size), F.struct(F.xxhash64("root", F.lit(turn)), F.xxhash64("node", F.lit(turn))))
            pairs = _spanning(placed, bool(near), hub=hub).where(f"root <> hub.root AND {close('size', 'hub.size')}")
            pairs = pairs.select(F.least("node", "hub.node").alias("a"), F.greatest("node", "hub.node").alias("b"))
        else:
            spanning = materialise(_spanning(placed, bool(near), members=F.count("*")), "spanning")
            one = spanning.where(F.col("members") <= PAIRWISE)
            two = one.select("sig", F.col("node").alias("b"), F.col("root").alias("other_root"), *[F.col(c).alias(f"other_{c}") for c in size])
            pairs = one.join(two, "sig").where(f"root <> other_root AND node < b AND {close('size', 'other_size')}").select(F.col("node").alias("a"), "b")
            live = materialise(spanning.where(F.col("members") > PAIRWISE).select("node", "root").distinct(), "live")
            held = blobs.join(light(live.select("node")), "node", "left_semi")
            pairs = pairs.unionByName(rare_pairs(live, held, read, sketches, overlap, near))
        pairs = pairs.distinct()
        if tried is not None:
            pairs = pairs.join(tried, ["a", "b"], "left_anti")
        if near:
            # Written first, so that the shuffles of groups are gone when sketches are shuffled.
            pairs = materialise(pairs, "candidates")
        pairs = materialise(plausible(pairs, sketches, overlap), "pairs")
        if not pairs.isEmpty():
            found = materialise(verify(pairs), "links")
            tried = pairs if tried is None else tried.union(pairs)
            links = found if links is None else links.union(found)
            with scratch(spark):
                label = keep(components(links), "components")
    return label
