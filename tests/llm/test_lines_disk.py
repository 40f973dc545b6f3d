"""What the line join leaves on disk while it runs."""

import random
from pathlib import Path

import numpy as np
from pyspark.sql import functions as F

from progression.llm import joining, lines, shared
from progression.plans.planner import plan_text


def test_shuffles_are_gone_once_their_table_is_written(spark, small):
    root = Path(spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()[0])
    held = lambda: {p.name for p in root.rglob("shuffle_*") if p.is_file()}
    docs = shared.table(spark, small, "documents")
    before, own = held(), spark.conf.get(shared._SWEPT)
    with shared.swept(spark):
        shared.materialise(docs.groupBy("doc_id").count(), "counted")
        assert held() <= before
    assert spark.conf.get(shared._SWEPT) == own
    lines.per_document(docs)
    assert held() <= before


def test_packed_entries_are_read_back():
    rng = np.random.default_rng(1)
    for nodes, smaller in ((3, True), (5000, True), (400_000, True), (70_000, False)):
        sig = np.sort(rng.integers(0, 1 << 63, 100_000).astype(np.uint64) & joining._SENT_ROLES)
        node = rng.integers(-(1 << 62), 1 << 62, nodes)[rng.integers(0, nodes, len(sig))]
        loose, tight = joining._entry(5, sig, node), joining._entry(5, sig, node, True)
        assert not smaller or sum(len(x) for x in tight[2:]) < sum(len(x) for x in loose[2:])
        for told, packed in ((loose, False), (tight, True)):
            got = joining._read_entry(*told[1:], packed)
            assert (got[0] == sig).all() and (got[1] == node).all()


def test_lines_of_lengths_apart_are_not_paired(spark, make, monkeypatch):
    rng = random.Random(5)
    letters = lambda n: "".join(rng.choice("abcdefghijklmnop") for _ in range(n))
    head = letters(60)
    rows = [(k, head + letters(39 + k) + "x") for k in range(25)] + [(100 + k, head + letters(40)) for k in range(3)]
    seen, plausible = [], joining.plausible

    def watched(pairs, sketches, overlap):
        one, two = (sketches.select(F.col("node").alias(x), F.col("size").alias(f"size_{x}")) for x in "ab")
        seen.extend((r.size_a, r.size_b) for r in pairs.join(one, "a").join(two, "b").collect())
        return plausible(pairs, sketches, overlap)

    monkeypatch.setattr(joining, "plausible", watched)
    assert lines.per_document(make(rows)).count() == len(rows)
    assert seen and all(abs(a - b) <= lines.edits_for(np.array([min(a, b) + lines.GRAM - 1]))[0] for a, b in seen)


def test_groups_are_parted_where_lengths_leave_a_gap(spark):
    near = lambda a, b: f"abs({a} - {b}) <= 5"
    rows = [(1, 10, False, 100), (1, 11, True, 105), (1, 12, True, 110), (1, 13, True, 116), (1, 14, True, 117), (1, 15, False, 130), (1, 15, True, 130), (2, 10, True, 100), (2, 11, False, 105), (2, 11, False, 105)]
    got = joining.parted(spark.createDataFrame(rows, "sig long, node long, role boolean, size int"), near).collect()
    groups = {}
    for r in got:
        groups.setdefault(r.sig, set()).add((r.node, r["size"]))
    assert sorted(map(sorted, groups.values())) == [[(10, 100), (11, 105)], [(10, 100), (11, 105), (12, 110)]]


def test_candidates_are_written_before_sketches_are_joined(spark, make, monkeypatch):
    seen, plausible = [], joining.plausible
    monkeypatch.setattr(joining, "plausible", lambda pairs, *rest: seen.append(plan_text(pairs)) or plausible(pairs, *rest))
    lines.per_document(make([(k, "a line that is much like the other ones " + "xyz"[k]) for k in range(3)]))
    assert seen and not any("Exchange" in x for x in seen)


def test_spanning_groups_are_the_same_either_way(spark):
    rows = [(1, 10, 10), (1, 11, 10), (2, 10, 10), (2, 12, 12), (2, 13, 12), (3, 14, 14)]
    placed = spark.createDataFrame(rows, "sig long, node long, root long")
    got = [sorted(map(tuple, joining._spanning(placed, once, members=F.count("*")).select("sig", "node", "root", "members").collect())) for once in (True, False)]
    assert got[0] == got[1] == [(2, 10, 10, 3), (2, 12, 12, 3), (2, 13, 12, 3)]


def test_only_long_lines_with_a_run_in_common_leave_their_units():
    rng = random.Random(11)
    letters = lambda n: "".join(rng.choice("abcdefgh ijklmnop") for _ in range(n))
    texts = [letters(100 + 37 * k) for k in range(40)]
    first = texts[5]
    # Edits are spread so that a segment is left at the start only, or, moved by all edits, at the end only.
    start = "".join("#" if k and k % 20 == 0 and k < 280 else c for k, c in enumerate(first))
    end = "#".join(first[k : k + 19] for k in range(0, 14 * 19, 19)) + first[14 * 19 :]
    packed = lambda ts: lines.Lines(np.frombuffer("".join(ts).encode(), np.uint8), np.cumsum([0, *map(len, ts)]))
    held = [texts[:20], [*texts[20:], start], [end, first, texts[7]], [start, texts[7] + "\n" + texts[7]]]
    rows = sorted((r for ts in held for r in lines.unit_rows(packed(ts))), key=lambda r: r[:2])
    found, units = [], {}
    for unit, *row in rows:
        got = units.setdefault(unit, lines.Unit(unit)).add(*row)
        found += list(zip(*(x.tolist() for x in got), strict=True)) if got else []
    node = {t: int(packed([t]).nodes()[0]) for t in (first, start, end)}
    assert {n for _, n, _, role in found if not role} >= {node[first], node[start]}
    groups = {}
    for sig, n, _, role in found:
        groups.setdefault(sig, []).append((n, role))
    for other in (start, end):
        assert any({node[first], node[other]} <= {n for n, _ in g} and not all(role for _, role in g) for g in groups.values())
    # Hashes are told apart by a few bits only, but of 40 lines with 30 segments each hardly another one is left.
    assert sum(len({n for n, _ in g}) > 1 for g in groups.values()) < 60 and len({n for g in groups.values() if not all(r for _, r in g) for n, _ in g}) < 15


def test_groups_of_the_same_nodes_are_one(spark):
    rows = [(s, n, n > 1, 100) for s in range(50) for n in (1, 2, 3)] + [(99, 1, False, 100), (99, 3, True, 100)]
    got = joining.parted(spark.createDataFrame(rows, "sig long, node long, role boolean, size int"), lambda a, b: f"abs({a} - {b}) <= 5").collect()
    assert len(got) == 5 and len({r.sig for r in got}) == 2
