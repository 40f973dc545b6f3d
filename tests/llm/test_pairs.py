"""Similarity joins against brute force: set components, line classes, phrases, components."""

import hashlib
import itertools
import random
import re
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from progression.llm import components, joining, lines, phrases, similar

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def sets_of(rows, size):
    out = []
    for _, text in rows:
        w = re.findall("[^\x20\x09-\x0d]+", (text or "").translate(LOWER))
        out.append({tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set()))
    return out


def classes(n, linked):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(range(n), 2):
        if linked(a, b):
            root[find(b)] = find(a)
    return [find(k) for k in range(n)]


def family(rng, n, words, edits):
    base = [f"w{rng.randrange(400)}" for _ in range(words)]
    out = []
    for _ in range(n):
        own = list(base)
        for _ in range(rng.randrange(edits + 1)):
            own[rng.randrange(len(own))] = f"x{rng.randrange(10**6)}"
        out.append(" ".join(own))
    return out


@pytest.mark.parametrize(("size", "percent"), [(3, 90), (5, 80)])
def test_set_components_equal_brute_force(spark, make, size, percent):
    rng = random.Random(size)
    texts = [t for k in range(5) for t in family(rng, 14, 30 + 60 * k, 5)]
    texts += ["Same TEXT here", "same text here", "one", "One", "", None, "a b", "a b", "a b c", "two words"]
    rows = [(100 - k, t) for k, t in enumerate(texts)] + [(None, texts[0]), (500, texts[0]), (500, texts[0])]
    sets = sets_of(rows, size)
    root = classes(len(rows), lambda a, b: bool(sets[a]) and bool(sets[b]) and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]))
    least = {}
    for (i, _), r in zip(rows, root, strict=True):
        if i is not None:
            least[r] = min(least.get(r, i), i)
    want = sorted(((i, len(s), least.get(r) if s else i) for (i, _), s, r in zip(rows, sets, root, strict=True)), key=str)
    df = similar.similarity_components(make(rows, {"node": "'clash'", "root": "1"}).repartition(5), size, percent)
    assert sorted(((r.doc_id, r.n_shingles, r.component_id) for r in df.collect()), key=str) == want
    kept = [(r.doc_id, r.text) for r in similar.drop_similar(make(rows, {"_id": "1", "n": "2"}), size, percent).collect()]
    groups = [classes_of for (_, _), s, classes_of in zip(rows, sets, root, strict=True) if s]
    assert len(kept) == len(set(groups)) + sum(not s for s in sets)
    least_of = {r: min((i is None, i or 0) for (i, _), q in zip(rows, root, strict=True) if q == r) for r in set(groups)}
    empty = [(i, t) for (i, t), s in zip(rows, sets, strict=True) if not s]
    assert sorted(((i is None, i or 0) for i, t in kept if (i, t) not in empty)) == sorted(least_of.values())


def test_repeated_and_missing_ids_are_told_apart(spark, make):
    """All rows share an id, or have none: one row of each text family stays, and no row meets all others."""
    rng = random.Random(3)
    texts = [t for _ in range(6) for t in family(rng, 5, 60, 1)]
    for i in (None, 4):
        rows = [(i, t) for t in texts + texts[:7]]
        sets = sets_of(rows, 5)
        root = classes(len(rows), lambda a, b: 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]))
        kept = [r.text for r in similar.drop_similar(make(rows), 5, 80).collect()]
        assert len(kept) == len(set(root)) and len({root[texts.index(t)] for t in kept}) == len(kept)
        found = lines.per_document(make([(i, t[:200]) for t in texts])).collect()
        assert len(found) == len(texts) and sum(r.n_lines - r.n_dropped for r in found) >= 1


@pytest.mark.parametrize("pairwise", [0, 8, 1000])
def test_families_just_below_the_threshold(spark, make, monkeypatch, pairwise):
    """Large groups share a common passage, or most of it, without being similar: no link, and no pair is lost within them, however groups are compared."""
    monkeypatch.setattr(joining, "PAIRWISE", pairwise)
    rng = random.Random(8)
    common = [f"c{k}" for k in range(40)]
    rows = [(k, " ".join(common + [f"u{rng.randrange(10**6)}" for _ in range(14)])) for k in range(60)]
    rows += [(1000 + k, f"{rows[k][1]} tail") for k in range(0, 60, 7)]
    sets = sets_of(rows, 5)
    root = classes(len(rows), lambda a, b: 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]))
    least = {}
    for (i, _), r in zip(rows, root, strict=True):
        least[r] = min(least.get(r, i), i)
    got = {r.doc_id: r.component_id for r in similar.similarity_components(make(rows).repartition(4), 5, 80).collect()}
    assert got == {i: least[r] for (i, _), r in zip(rows, root, strict=True)}
    body = "".join(rng.choice("abcdefgh ijklmnop") for _ in range(150))
    long = [(k, body + "".join(rng.choice("abcdefghijklmnop") for _ in range(60))) for k in range(40)]
    long += [(500 + k, long[k][1][:-3] + "###") for k in range(0, 40, 5)]
    found = {r.doc_id: r.n_dropped for r in lines.per_document(make(long).repartition(3)).collect()}
    assert found == {i: int(i >= 500) for i, _ in long}


def test_one_deletion_segments_find_all(monkeypatch):
    """With loose segments forced, every similar pair still shares a signature."""
    rng = np.random.default_rng(1)
    bands = similar.Bands(80, None, 60)
    bands.plan = [(bands.differences(k) + 1 - 2 * ((bands.differences(k) + 1) // 2), (bands.differences(k) + 1) // 2, 0) for k in range(len(bands.low))]
    bands.exact, bands.loose, bands.spare = np.array(bands.plan).T
    for _ in range(150):
        n = int(rng.integers(1, 50))
        a = rng.integers(1, 2**62, n).astype(np.uint64)
        b = np.concatenate([a[int(rng.integers(0, max(1, n // 8 + 1))) :], rng.integers(1, 2**62, int(rng.integers(0, max(1, n // 8 + 1)))).astype(np.uint64)])
        a, b = np.unique(a), np.unique(b)
        if not len(b) or not similar.similar(a, b, 80):
            continue
        sig, owner = bands.signatures([a, b])
        assert set(sig[owner == 0].tolist()) & set(sig[owner == 1].tolist())


def lev(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.text("abé", max_size=12), st.text("abé", max_size=12)), min_size=1, max_size=6), st.integers(1, 4))
def test_banded_distance(pairs, most):
    sides = [[np.array([ord(c) for c in p[k]], np.uint32) for p in pairs] for k in (0, 1)]
    assert lines.banded_distance(*sides, most).tolist() == [min(lev(a, b), most + 1) for a, b in pairs]


def test_line_classes_equal_brute_force(spark, make):
    rng = random.Random(4)
    pool = ["".join(rng.choice("abcde fghé") for _ in range(rng.randrange(5, 90))) for _ in range(25)]
    pool = [p.strip() + "x" for p in pool]

    def edit(line):
        out = list(line)
        for _ in range(rng.randrange(4)):
            at = rng.randrange(len(out))
            out[at : at + rng.randrange(2)] = rng.choice(["", "z", "yy"])
        return "".join(out)

    rows = [(k % 40, "\n".join(edit(rng.choice(pool)) for _ in range(rng.randrange(1, 5))) + rng.choice(["", "\n \n", "\n"])) for k in range(40)]
    rows += [(None, pool[0]), (77, None), (78, ""), (79, pool[0] + "\n" + pool[0])]
    every = [((i is not None, i or 0), n, x) for i, t in rows for n, x in enumerate((t or "").split("\n")) if x.strip()]
    distinct = sorted({x for *_, x in every})
    allowed = lambda a, b: int(lines.edits_for(np.array([min(len(a), len(b))]))[0])
    root = classes(len(distinct), lambda a, b: abs(len(distinct[a]) - len(distinct[b])) <= 2 and lev(distinct[a], distinct[b]) <= allowed(distinct[a], distinct[b]))
    where = dict(zip(distinct, root, strict=True))
    first = {}
    for at in sorted(every):
        first.setdefault(where[at[2]], at[:2])
    want = sorted((p, n) for p, n, x in every if first[where[x]] != (p, n))
    got = lines.per_document(make(rows, {"number": "1", "class": "'x'"}).repartition(3)).collect()
    assert len(got) == len(rows)
    assert sorted(((r.doc_id is not None, r.doc_id or 0), x.number) for r in got for x in r.lines if x.dropped) == want
    kept = lines.drop_repeated_lines(make([(1, "only line here\nsecond"), (2, "only line here\n\nthird"), (3, None)])).collect()
    assert {r.doc_id: r.text for r in kept} == {1: "only line here\nsecond", 2: "\nthird", 3: None}
    assert lines.per_document(make(rows).limit(0)).count() == 0


@pytest.mark.parametrize("most", [3, 31, 32, 90])
def test_wide_distance(most):
    rng = random.Random(most)
    for n in (0, 1, most, 5 * most):
        a = [rng.randrange(4) for _ in range(n)]
        b = list(a)
        for _ in range(rng.randrange(2 * most + 2)):
            at = rng.randrange(len(b) + 1)
            b[at : at + rng.randrange(3)] = [rng.randrange(4)] * rng.randrange(3)
        x, y = (np.array(v, np.uint32) for v in (a, b))
        want = min(lev(a, b), most + 1)
        assert lines.wide_distance(x, y, most) == lines.wide_distance(y, x, most) == want
        if most <= lines.WORD_EDITS:
            assert lines.banded_distance([x], [y], most).tolist() == [want]


def test_long_lines_link_within_their_percentage(spark, make):
    """Edits spread as evenly as can be, up to the most a length allows, and one more; a chain is no link."""
    rng = random.Random(9)
    rows, want = [], {}
    for k, n in enumerate([100, 101, 119, 139, 160, 333, 400, 639, 640, 700, 1500, 4000]):
        base = "".join(rng.choice("abcdefgh ijklmnop") for _ in range(n - 1)) + "x"
        allowed = int(lines.edits_for(np.array([n]))[0])
        assert allowed == n * lines.PERCENT // 100 > 2
        for j, (edits, put) in enumerate([(allowed, "#"), (allowed + 1, "#"), (allowed, "#?"), (allowed + 1, "#?")]):
            own = list(base)
            for e in range(edits):
                at = (e + 1) * n // (edits + 1)
                own[at] = own[at] + "?" if len(put) == 2 else put
            doc = 10 * k + 1000 * j
            line, other = "".join(own), base
            if j:  # another alphabet keeps the four pairs of a length apart
                line, other = (x.translate({ord(c): chr(ord(c) + 0x100 * j) for c in set(base)}) for x in (line, other))
            assert lev(line, other) == edits if n < 700 else True
            rows += [(doc, other), (doc + 1, line)]
            want[doc + 1] = int(edits <= allowed)
    got = {r.doc_id: r.n_dropped for r in lines.per_document(make(rows).repartition(3)).collect()}
    assert {d: got[d] for d in want} == want and sum(got.values()) == sum(want.values())


def test_line_sketches_bound_differences():
    rng = random.Random(14)
    for n in (0, 3, 5, 40, 300, 3000):
        a = [rng.randrange(97, 123) for _ in range(n)]
        b = list(a)
        for _ in range(rng.randrange(6)):
            if b:
                b[rng.randrange(len(b))] = 35
        points = np.array(a + [10] + b, np.uint32)
        words, bounds = lines.line_sketches(points, np.array([0, n + 1]), np.array([n, 2 * n + 1]))
        one, two = words[: bounds[1]], words[bounds[1] :]
        grams = [Counter(tuple(x[k : k + lines.GRAM]) for k in range(n - lines.GRAM + 1)) for x in (a, b)]
        apart = sum(((grams[0] - grams[1]) + (grams[1] - grams[0])).values())
        assert len(one) == len(two) and int(np.bitwise_count((one ^ two).view(np.uint64)).sum()) <= apart


def test_phrases_equal_brute_force(spark, make):
    rng = random.Random(7)
    word = lambda: rng.choice(["the", "of", "Zeta", "naïve", "x9", "漢字", "q", "unit"])
    items = [(k, " ".join(word() for _ in range(rng.choice([3, 9, 10, 14, 25])))) for k in range(12)] + [(50, None), (51, ""), (52, "!!"), (3, "repeated id item words"), (None, "item without an id")]
    docs = []
    for k in range(60):
        body = [word() for _ in range(rng.randrange(0, 60))]
        if k % 3 == 0:
            body[rng.randrange(len(body) + 1) : 0] = re.findall(r"\S+", (items[k % 12][1]).upper())
        docs.append((k, ", ".join(body)))
    docs += [(200, None), (201, ""), (5, "twice"), (None, "item, WITHOUT an id!")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    want = sorted(phrases.brute_force(docs, items), key=str)
    for size in (phrases.BLOCK_BYTES, 300):
        found = phrases.find_contamination(make(docs, {"segment": "1", "row": "2"}).repartition(4), bench, block_bytes=size)
        got = sorted(((r.doc_id, r.n_words, r.n_hit, len(r["items"]), hashlib.sha256(",".join(r["items"]).encode()).hexdigest(), r.n_hit > 0, len(r.near)) for r in found.collect()), key=str)
        assert got == want
    moved = [(1, "one two three four five extra six seven eight nine ten"), (2, "ten nine eight seven six five four three two one"), (3, "one two three four five " + "gap " * 9 + "six seven eight nine ten")]
    item = spark.createDataFrame([(1, "one two three four five six seven eight nine ten")], "item_id long, text string")
    assert {r.doc_id: (r.n_hit, len(r.near)) for r in phrases.find_contamination(make(moved), item).collect()} == {1: (0, 1), 2: (0, 1), 3: (0, 0)}
    clean = sorted((r.doc_id for r in phrases.drop_contaminated(make(docs), bench).collect()), key=str)
    assert clean == sorted((w[0] for w in want if not w[5]), key=str)
    assert phrases.find_contamination(make(docs), bench.limit(0)).where("n_hit > 0").count() == 0
    assert phrases.find_contamination(make(docs).limit(0), bench).count() == 0


def test_proximity(spark, make):
    index = phrases.build_index(make([(1, "alpha x beta y gamma"), (2, "alpha beta"), (3, "gamma x x x x x beta alpha"), (4, None)]))
    assert {(r.doc_id, r.width) for r in phrases.proximity(index, ["Alpha", "beta", "gamma"], 5).collect()} == {(1, 5)}
    assert phrases.proximity(index, ["alpha", "absent"], 5).count() == 0


def test_components_of_chains_and_stars(spark):
    rng = random.Random(2)
    edges = [(k, k + 1) for k in range(60)] + [(100, 100 + k) for k in range(1, 40)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(45)] + [(5, 5)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        lo, hi = sorted((find(a), find(b)))
        root[hi] = lo
    want = {(x, find(x)) for e in edges if e[0] != e[1] for x in e}
    got = {(r.node, r.root) for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == want
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0
