"""The pipeline: stages, their columns and effects, and the registered queries."""

import pytest

import __spark_entry__ as entry
import corpus_pipeline as pipeline
from progression.llm import phrases, quality, registry, similar


def test_stages_one_by_one(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns = docs.columns
    counts = [docs.count()]
    for name, stage in pipeline.STAGES:
        docs = stage(spark, docs, small)
        assert name == pipeline.STAGES[-1][0] or docs.columns == columns
        docs = spark.createDataFrame(docs.collect(), docs.schema)
        counts.append(docs.count())
        if name == "quality_rules":
            assert quality.judge(quality.ledger(docs)).where("NOT kept").count() == 0
        if name == "ngram_jaccard_join":
            ids = [r.component_id for r in similar.similarity_components(docs, 5, 80).collect()]
            assert len(ids) == len(set(ids))
        if name == "benchmark_decontamination":
            assert phrases.find_contamination(docs, spark.read.parquet(f"{small}/benchmark.parquet")).where("n_hit > 0").count() == 0
    assert counts[0] >= counts[1] >= counts[2] >= counts[3] and counts[4] == counts[5]
    assert pipeline.run(spark, small).count() == counts[5]


@pytest.mark.parametrize("stage", range(5))
def test_stages_take_empty_tables_and_nulls(spark, small, make, stage):
    run = pipeline.STAGES[stage][1]
    assert run(spark, make([(1, "x")]).limit(0), small).count() == 0
    odd = make([(None, None), (1, None), (2, ""), (3, "word " * 60), (3, "word " * 60)])
    assert run(spark, odd, small).count() >= 0


def test_pipeline_equals_plain_python(spark, make, tmp_path):
    """Every stage on a fixture against brute force: rules, pairs, windows, the mix's budget, the plain tokenizer."""
    import random
    import re
    import zlib
    from collections import Counter

    import numpy as np
    from tokenizers import Tokenizer

    from progression.llm import tokens

    rng = random.Random(12)
    word = lambda: f"w{rng.randrange(3000)}"
    bench = [(k, " ".join(word() for _ in range(25))) for k in range(4)] + [(9, "short item")]
    base = [[word() for _ in range(rng.randrange(40, 160))] for _ in range(40)]
    texts = [" ".join(x) for x in base]
    for x in base[:12]:  # near copies
        own = list(x)
        own[rng.randrange(len(own))] = "changed"
        texts.append(" ".join(own))
    texts += texts[5:8] + [" ".join(word() for _ in range(60)) + " " + bench[1][1], " ".join(bench[2][1].upper().split()[:12]) + " " + " ".join(word() for _ in range(55)), "# " * 200, "a b " * 60, "short", "", None]
    rows = [(k, t, rng.choice("ab")) for k, t in enumerate(texts)] + [(3, " ".join(word() for _ in range(70)), "a"), (None, " ".join(word() for _ in range(60)), "b"), (7, texts[7], "b")]
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    make(rows).write.parquet(f"{tmp_path}/documents.parquet")
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    words = lambda t: re.findall("[^\x20\x09-\x0d]+", t or "")

    def fine(t):
        w = words(t)
        grams = Counter(zip(w, w[1:], w[2:]))
        repeated = {p for k in range(len(w) - 2) if grams[tuple(w[k : k + 3])] > 1 for p in (k, k + 1, k + 2)}
        symbols, chars = len(re.findall("[#*$%&|<>]", t or "")), sum(map(len, w))
        return not (len(w) < 50 or 100 * len(repeated) > 50 * len(w) or 2 * symbols > 3 * len(w) or chars < 2 * len(w) or chars > 25 * len(w))

    left = [r for r in rows if fine(r[1])]
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in (words((r[1] or "").translate(lower)) for r in left)]
    root = list(range(len(left)))
    find = lambda x: x if root[x] == x else find(root[x])
    for a in range(len(left)):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                root[find(a)] = find(b)
    groups = {}
    for k, r in enumerate(left):
        groups.setdefault(find(k), []).append(r)
    ids = Counter(min((r[0] is None, r[0] or 0) for r in g) for g in groups.values())
    found = phrases.brute_force([(k, t) for k, t in enumerate(t for t, in {(r[1],) for r in left})], bench)
    hit = {t for (t,), f in zip({(r[1],) for r in left}, found, strict=True) if f[5]}
    docs, seen = spark.read.parquet(f"{tmp_path}/documents.parquet"), {}
    for name, stage in pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        docs = spark.createDataFrame(docs.collect(), docs.schema)
        seen[name] = [(r.doc_id, r.text, r.source) for r in docs.collect()]
    assert sorted(seen["quality_rules"], key=str) == sorted(left, key=str)
    after = seen["ngram_jaccard_join"]
    assert len(after) == len(groups) and Counter((i is None, i or 0) for i, *_ in after) == ids
    bad = [r for r in after if r[1] in hit]
    assert sorted(seen["benchmark_decontamination"], key=str) == sorted((r for r in after if r[1] not in hit), key=str) and bad
    kept = seen["benchmark_decontamination"]
    made = Counter(seen["budget_mix"])
    assert set(made) <= set(kept) and max(made.values()) <= 3
    size = Counter()
    for _, t, s in kept:
        size[s] += len(words(t))
    taken = Counter()
    for (_, t, s), n in made.items():
        taken[s] += n * len(words(t))
    total = sum(size.values())
    level = {"a": total / 3, "b": 2 * total / 3}
    if level["b"] > 3 * size["b"]:
        level = {"a": min(total - 3 * size["b"], 3 * size["a"]), "b": 3 * size["b"]}
    elif level["a"] > 3 * size["a"]:
        level = {"a": 3 * size["a"], "b": min(total - 3 * size["a"], 3 * size["b"])}
    assert all(abs(taken[s] - level[s]) <= max(len(words(t)) for _, t, x in kept if x == s) for s in size)
    plain = Tokenizer.from_file(tokens.vocabulary_path())
    want = Counter({(i, zlib.crc32(np.array([*plain.encode(t, add_special_tokens=False).ids, 2], "<u4").tobytes())): 0 for i, t, _ in made})
    for (i, t, _), n in made.items():
        want[i, zlib.crc32(np.array([*plain.encode(t, add_special_tokens=False).ids, 2], "<u4").tobytes())] += n
    assert Counter((r.doc_id, r.ids_crc32) for r in pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).collect()) == want


def test_ten_operators_and_pipeline_are_registered():
    names = set(entry.queries())
    assert "pipeline" in names and {f"op{n}_" for n in range(1, 11)} == {next(x[: len(f"op{n}_")] for x in names if x.startswith(f"op{n}_")) for n in range(1, 11)}
    assert set(registry.ORACLES) <= set(registry.QUERIES)


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(name, spark, small):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    df = registry.QUERIES[name](spark, small)
    found = con.sql(registry.ORACLES[name])
    order = sorted(df.columns)
    rows = lambda data, cols: sorted((tuple(r[cols.index(c)] for c in order) for r in data), key=str)
    assert rows(df.collect(), df.columns) == rows(found.fetchall(), found.columns)
