"""Very long texts, whole: every operator on texts of some hundred thousand words beside ordinary, empty and null ones."""

import random

import pytest

from progression.llm import backoff, lines, mixing, phrases, quality, secrets, similar, tokens

WORDS = 300_000


@pytest.fixture(scope="module")
def long_words():
    rng = random.Random(77)
    return [f"w{rng.randrange(60_000)}" for _ in range(WORDS)]


def others(text):
    return [(2, "a short text of a few words"), (3, ""), (4, None), (None, text[:100])]


def test_scores_count_every_word(make, long_words):
    text = " ".join(long_words)
    rows = {r.doc_id: r for r in backoff.score(make([(1, text), *others(text)])).collect()}
    assert rows[1].n_words == WORDS == rows[1].n_order1 + rows[1].n_order2 + rows[1].n_order3 + rows[1].n_unseen
    assert rows[3].n_words == rows[4].n_words == 0


def test_sets_of_long_texts_are_compared_whole(make, long_words):
    near = list(long_words)
    for k in range(0, WORDS, 200):  # 1500 words: six in a hundred five-word shingles are lost on either side
        near[k] = "changed"
    far = list(long_words)
    for k in range(0, WORDS, 30):
        far[k] = "elsewhere"
    rows = [(1, " ".join(long_words)), (5, " ".join(near)), (6, " ".join(far)), *others("x")]
    got = {r.doc_id: r.component_id for r in similar.similarity_components(make(rows), 5, 80).collect()}
    assert got[1] == got[5] == 1 and got[6] == 6


def test_long_lines_are_compared_whole(make, long_words):
    line = " ".join(long_words[:30_000])
    edited = line[:1000] + "#" + line[1001:80_000] + line[80_003:] + "!"
    got = {r.doc_id: (r.n_lines, r.n_dropped) for r in lines.per_document(make([(1, line), (5, "first\n" + edited), *others("x")])).collect()}
    assert got[1] == (1, 0) and got[5] == (2, 1) and got[3] == got[4] == (0, 0)


def test_passages_are_found_at_the_far_end(spark, make, long_words):
    passage = " ".join(f"q{k}" for k in range(12))
    bench = spark.createDataFrame([(1, passage), (2, " ".join(long_words[150_000:150_020])), (3, "not here at all in any of these")], "item_id long, text string")
    got = {r.doc_id: r for r in phrases.find_contamination(make([(1, " ".join(long_words) + " " + passage.upper()), *others("x")]), bench).collect()}
    assert got[1].n_words == WORDS + 12 and got[1].n_hit == 32 and got[1]["items"] == ["1", "2"] and got[2].n_hit == 0


def test_mix_takes_long_texts_as_one_document(make, long_words):
    rows = [(1, " ".join(long_words), "a"), (2, "b " * 40_000, "b"), (3, "b " * 41_000, "b"), (4, None, "a"), (5, "", None)]
    got = {r.doc_id: r for r in mixing.mix(make(rows)).collect()}
    assert got[1].size == WORDS and got[1].taken % WORDS == 0 and got[1].taken <= 3 * WORDS and got[4].taken == got[5].taken == 0


def test_rules_and_secrets_read_to_the_end(make, long_words):
    text = " ".join(long_words) + " token=k3J9x0Qw8Zr7Tb5L"
    found = {r.doc_id: r for r in quality.judge(quality.ledger(make([(1, text), *others("x")]))).collect()}
    assert found[1].n_words == WORDS + 1 and found[1].kept and not found[4].kept
    spans = {r.doc_id: r.candidates for r in secrets.scan(make([(1, text), *others("x")])).collect()}
    assert [(s.kind, s.end) for s in spans[1]] == [("assign", len(text))] and not spans[4]


def test_shards_hold_long_texts_whole(make, long_words):
    text = " ".join(long_words)
    got = {r.doc_id: r for r in tokens.encode_corpus(make([(1, text), *others("x")])).collect()}
    assert got[1].n_tokens > WORDS and got[4].n_tokens == 1 and got[2].start == got[1].start + got[1].n_tokens
