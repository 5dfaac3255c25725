"""Relative Lempel-Ziv factors point to equal words elsewhere, and words are told apart by more than sums."""

from __future__ import annotations

import random

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from cohesion.llm import minhash, span_dedup, wordhash
from tests.llm import brute


def thue_morse(letters: str, doublings: int) -> str:
    word = letters[0]
    for _ in range(doublings):
        word += word.translate(str.maketrans(letters, letters[::-1]))
    return word


def test_words_that_defeat_polynomial_hashes_differ():
    one, two = thue_morse("ab", 10), thue_morse("ba", 10)
    words = [one, two, one[:60], two[:60], one[:64], two[:64], "a" * 9, "a" * 8, "a" * 8 + "b", "aaaaaaaab"]
    for salt in (0, 1):
        (found,) = wordhash.chunks(pa.array([" ".join(words)]), salt=salt)
        assert len(set(found.hashes[:9].tolist())) == 9 and found.hashes[8] == found.hashes[9]
    (folded,) = wordhash.chunks(pa.array(["ABCDEFGHIJ abcdefghij ÄBCDEFGHIJ äbcdefghij"]), fold=True)
    assert folded.hashes[0] == folded.hashes[1] and folded.hashes[2] != folded.hashes[3]


def test_documents_of_such_words_stay_apart(spark):
    one, two = thue_morse("ab", 10), thue_morse("ba", 10)
    rows = [(i, " ".join(x if n % 2 else f"w{n}" for n in range(35))) for i, x in ((1, one), (2, two))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert [r.n_removed for r in span_dedup.remove_repeated(docs).collect()] == [0, 0]
    assert sorted((r.doc_id, r.component_id, r.kept) for r in minhash.near_duplicates(docs).collect()) == [(1, 1, True), (2, 2, True)]


def corpus(rng: random.Random) -> list[tuple[int, str]]:
    word = lambda: f"w{rng.randrange(300)}"
    passages = [" ".join(word() for _ in range(rng.randrange(34, 70))) for _ in range(6)]
    made = [(i, " ".join(rng.choice(passages) if rng.random() < 0.5 else " ".join(word() for _ in range(rng.randrange(1, 40))) for _ in range(rng.randrange(1, 7)))) for i in range(50)]
    made += [(60, "a " * 300), (61, passages[0] + " " + passages[0]), (62, None), (63, ""), (64, passages[1] + " x " * 40 + passages[1])]
    return made


def test_factors_are_the_words_at_their_sources(spark):
    rows = corpus(random.Random(4))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    factors, texts = span_dedup.factorise(span_dedup._rows(docs, "text"))
    at = {r["first"]: r["text"].split() for r in texts.collect()}
    found = factors.collect()
    assert found
    for r in found:
        words, covered = at[r["first"]], set()
        for begin, length, source in zip(r["begins"], r["lengths"], r["sources"]):
            home = max(f for f in at if f << span_dedup.BLOCK_BITS <= source)
            there = source - (home << span_dedup.BLOCK_BITS)
            assert (home, there) != (r["first"], begin) and length >= span_dedup.WINDOW
            assert at[home][there : there + length] == words[begin : begin + length]
            covered |= set(range(begin, begin + length))
        seen = {tuple(w[i : i + 35]) for f, w in at.items() if f != r["first"] for i in range(len(w) - 34)}
        own = [tuple(words[i : i + 35]) for i in range(len(words) - 34)]
        assert covered == {j for i, x in enumerate(own) if x in seen or own.count(x) > 1 for j in range(i, i + 35)}
    assert span_dedup.count_wrong(factors, texts) == 0
    broken = factors.withColumn("lengths", F.transform("lengths", lambda n: n - 1))
    assert span_dedup.count_wrong(broken, texts) > 0


def test_texts_of_many_blocks(spark, monkeypatch):
    """A text longer than a block is one reference: places run on across its blocks."""
    rng = random.Random(2)
    long = " ".join(f"v{rng.randrange(10**6)}" for _ in range(span_dedup.BLOCK + 500))
    words = long.split()
    rows = [(1, long), (2, "intro " + " ".join(words[span_dedup.BLOCK - 40 : span_dedup.BLOCK + 60]) + " end"), (3, " ".join(words[:50])), (4, " ".join(words[-36:]) + " z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, span_dedup.remove_repeated(docs).collect())) == sorted(brute.repeated(rows))


def test_greedy_parse_takes_what_reaches_furthest():
    assert span_dedup.parse_factors([]) == []
    assert span_dedup.parse_factors([(0, 40, 1), (3, 50, 2), (5, 45, 3), (30, 90, 4), (95, 130, 5)]) == [(0, 40, 1), (30, 90, 4), (95, 130, 5)]
    assert span_dedup._cut([b"%d" % i for i in range(10)], [(1, 4), (3, 6)]) == (5, [b"0", b"6", b"7", b"8", b"9"])
    assert np.array_equal(span_dedup.matches_of(0, np.array([3, 1, 2, 2])), [(1, 38, 0)])
