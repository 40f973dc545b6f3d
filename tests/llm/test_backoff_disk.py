"""What the backoff scores with a row for each n-gram hold on disk while they run."""

import random

from pyspark.sql import functions as F

from progression.llm import backoff, shared


def _docs(make):
    rng = random.Random(9)
    rows = [(k, " ".join(rng.choice(["the", "The", "of", f"r{rng.randrange(60)}"]) for _ in range(rng.randrange(0, 60)))) for k in range(60)]
    return make([*rows, (100, None), (101, ""), (None, "the of the of"), (5, "the of"), (5, "the of"), (102, "nobody says this twice")])


def test_passes_give_the_scores_of_the_packed_form(spark, make, monkeypatch):
    monkeypatch.setattr(backoff, "RANGES", 2)
    monkeypatch.setattr(backoff, "SHARES", 3)
    df = _docs(make).repartition(3)
    for order, leave_out in ((3, True), (2, False)):
        want = sorted(map(str, backoff.score(df, order, 0.4, leave_out).collect()))
        for pass_words in (1, 10**9):
            assert sorted(map(str, backoff.score_rows(df, order, 0.4, leave_out, pass_words).collect())) == want


def test_no_pass_writes_the_rows_of_all(spark, make, monkeypatch, tmp_path):
    monkeypatch.setattr(backoff, "RANGES", 4)
    monkeypatch.setattr(backoff, "SHARES", 5)
    df = _docs(make).coalesce(1)
    whole = backoff.score_rows(df, pass_words=10**9).count()
    held, written, swept = [], backoff.materialise, spark.conf.get(shared._SWEPT)

    def watched(frame, tag, **options):
        out = written(frame, tag, **options)
        held.append((tag, out))
        if tag == "hashed":
            n_grams = backoff.gram_rows(out, backoff.ORDER).count()
            parts = [backoff.gram_rows(out, backoff.ORDER, lambda w, k=k: F.pmod(w, F.lit(backoff.RANGES)) == k).count() for k in range(backoff.RANGES)]
            assert sum(parts) == n_grams and max(parts) < n_grams
        if tag == "totals":
            # An n-gram of one document has no count left for it, so it is not kept.
            texts = next(f for t, f in held if t == "hashed")
            assert out.join(backoff.gram_rows(texts, backoff.ORDER), "gram").groupBy("gram").agg(F.count_distinct("row").alias("n")).where("n < 2").isEmpty()
        return out

    monkeypatch.setattr(backoff, "materialise", watched)
    monkeypatch.setattr(shared, "shared_dir", lambda spark: f"file://{tmp_path}")
    assert backoff.score_rows(df, pass_words=1).count() == whole
    tags = [t for t, _ in held]
    assert (tags.count("totals"), tags.count("told")) == (backoff.RANGES, backoff.SHARES)
    assert not list(tmp_path.rglob("told-*")) and len(list(tmp_path.glob("row-scores-*"))) == 1
    assert spark.conf.get(shared._SWEPT) == swept
