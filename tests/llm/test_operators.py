from __future__ import annotations

import base64
import random

import numpy as np
from cohesion import _tokenizer_assets
import pyarrow as pa
import pytest

from cohesion.llm import byte_bpe, decontam, exact_dedup, html_text, language_id, minhash, queries, span_dedup, token_counts, token_files, toxicity, wordhash
from cohesion.llm.paths import BYTE_PATTERN, byte_ranks, word_vocabulary
from tests.llm import brute

SF = "/root/testdata/sf0.001"


def rng_text(rng: random.Random, n: int, vocabulary: int = 30) -> str:
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


def tricky_texts() -> list[tuple[int, str | None]]:
    """Nulls, empty texts, odd spaces, copies, near copies, shared passages, a long text."""
    rng = random.Random(4)
    passage = rng_text(rng, 60, 5000)
    base = rng_text(rng, 200, 5000)
    near = base.split()
    near[100] = "changed"
    texts = [None, "", "   ", "one", "One", "one two\tthree\nfour", "one two three four", base, base, base.upper(), " ".join(near), passage, "x " + passage, passage + " y z", "a " * 50, "a " * 90]
    texts += [rng_text(rng, 40, 5000) + " " + passage[: rng.randrange(50, 300)] for _ in range(6)] + [rng_text(rng, 30_000, 40), "  double  spaces \n kept ", "é́ ñ İstanbul ΣΑΣ ß   wide", "don't I'll 1234 ### <|endoftext|> x"]
    return [(10 * i + 3, t) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def rows():
    return tricky_texts()


@pytest.fixture(scope="module")
def docs(spark, rows):
    """With columns whose names clash with results, and an extra one."""
    return spark.createDataFrame([(i, t, "x", 7, i % 3) for i, t in rows], "doc_id long, text string, kept string, n_tokens int, score int").repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")


def got(df) -> list[tuple]:
    return sorted(tuple(r) for r in df.collect())


def sf_rows(spark, name: str, *columns: str) -> list[tuple]:
    return [tuple(r) for r in spark.read.parquet(f"{SF}/{name}.parquet").select(*columns).collect()]


@pytest.fixture(scope="module")
def sf_docs(spark):
    return sf_rows(spark, "documents", "doc_id", "text")


# -- words and hashes -----------------------------------------------------------------


def test_words_are_those_of_the_patterns(rows):
    for accept, fold, pattern in ((wordhash.NON_SPACE, False, brute.SPACE_WORD), (wordhash.ALNUM, True, brute.ALNUM_WORD)):
        for words in wordhash.chunks(pa.array([t for _, t in rows]), accept, fold):
            for doc in range(words.n_docs):
                text = rows[words.first_row + doc][1] or ""
                found = [words.word(i) for i in range(words.bounds[doc], words.bounds[doc + 1])]
                if fold:
                    found, text = [w.lower() for w in found], text.translate(brute.LOWER)
                assert [w.decode() for w in found] == pattern.findall(text)


def test_grams_depend_on_words_alone():
    column = pa.array(["a b c d e", "x A  b\tC d e", None, "a b c d"])
    (words,) = wordhash.chunks(column, wordhash.NON_SPACE, True)
    grams = words.grams(4)[words.valid(4)]
    assert len(grams) == 2 + 3 + 1
    assert grams[0] == grams[3] == grams[5] and grams[1] == grams[4]


# -- exact operators against brute force ---------------------------------------------------


def test_exact_dedup(docs, rows, none):
    assert got(exact_dedup.exact_dedup(docs)) == sorted(brute.exact(rows))
    assert got(exact_dedup.exact_dedup(none)) == []
    kept = {r[0] for r in brute.exact(rows) if r[3]}
    left = exact_dedup.distinct_documents(docs)
    assert left.columns == docs.columns and {r.doc_id for r in left.collect()} == kept


def test_exact_dedup_repeats_and_null_ids(spark):
    df = spark.createDataFrame([(5, "a"), (5, "a"), (None, "a"), (None, "b"), (7, None), (2, "")], "doc_id long, text string")
    out = {(r.doc_id, r.keep_id, r.group_size, r.kept) for r in exact_dedup.exact_dedup(df).collect()}
    assert out == {(5, 5, 3, True), (None, 5, 3, False), (None, None, 1, True), (7, 7, 2, True), (2, 7, 2, False)}
    left = exact_dedup.distinct_documents(df).collect()
    assert sorted(map(str, left)) == sorted(map(str, [r for r in df.distinct().collect() if r.doc_id != 2 and (r.doc_id, r.text) != (None, "a")]))


@pytest.mark.parametrize("runs, fan_in", [(1, 2), (8, 2), (256, 16)])
def test_merge_tree_shapes(docs, rows, runs, fan_in):
    digests = exact_dedup._digested(docs, "doc_id", "text")
    out = {(r.keep_id, r.group_size) for r in exact_dedup.merge_runs(digests, "min", runs, fan_in).collect()}
    groups = {}
    for i, t in rows:
        groups.setdefault(t or "", []).append(i)
    assert out == {(min(g), len(g)) for g in groups.values()}


def test_repeated_spans(docs, rows, none, spark):
    assert got(span_dedup.remove_repeated(docs)) == sorted(brute.repeated(rows))
    assert got(span_dedup.remove_repeated(none)) == []


def test_repeated_spans_random(spark):
    rng = random.Random(9)
    passages = [rng_text(rng, rng.randrange(30, 60), 500) for _ in range(8)]
    made = [(i, " ".join(rng.choice(passages) if rng.random() < 0.5 else rng_text(rng, rng.randrange(1, 40), 500) for _ in range(rng.randrange(1, 6)))) for i in range(60)]
    made += [(100, made[0][1]), (100, made[0][1])]
    assert got(span_dedup.remove_repeated(spark.createDataFrame(made, "doc_id long, text string"))) == sorted(brute.repeated(made))


def test_factors_cover_the_windows():
    matches = span_dedup.matches_of(7, np.array([0, 1, 5, 40, 100]), 35)
    assert matches == [(0, 36, 7), (5, 40, 7), (40, 75, 7), (100, 135, 7)]
    assert [f[:2] for f in span_dedup.parse_factors(matches)] == [(0, 36), (5, 40), (40, 75), (100, 135)]
    values = np.array([5, 3, 3, 9, 1, 1, 7], dtype=np.uint64)
    assert span_dedup._least_in_window(values, 3).tolist() == [2, 2, 4, 5, 5]


def test_near_duplicates(docs, rows, none):
    assert got(minhash.near_duplicates(docs)) == sorted(brute.near(rows))
    assert got(minhash.near_duplicates(none)) == []


def test_near_duplicates_hot_groups(spark, monkeypatch):
    """Groups of graded near copies, more than a block, with members near nothing."""
    monkeypatch.setattr(minhash, "BLOCK", 8)
    rng = random.Random(3)
    made = []
    for g in range(3):
        base = rng_text(rng, 120, 4000).split()
        for i in range(40):
            copy = list(base)
            for _ in range(rng.randrange(0, 9)):
                copy[rng.randrange(len(copy))] = f"e{rng.random()}"
            made.append((1000 * g + i, " ".join(copy)))
    rng.shuffle(made)
    out = got(minhash.near_duplicates(spark.createDataFrame(made, "doc_id long, text string")))
    assert out == sorted(brute.near(made))


def test_near_duplicates_null_and_repeated_ids(spark):
    df = spark.createDataFrame([(None, "a b c d e f"), (3, "a b c d e f"), (9, "a b c d e f"), (9, "q r s t u v"), (12, "q r s t u v")], "doc_id long, text string")
    out = sorted(((r.doc_id, r.component_id, r.kept) for r in minhash.near_duplicates(df).collect()), key=str)
    assert out == sorted([(None, None, True), (3, 3, True), (9, 3, False), (9, 3, False), (12, 3, False)], key=str)


def test_contamination(spark, docs, rows, none):
    words = rows[11][1].split()
    items = [(1, " ".join(words[5:40]).upper()), (2, "one"), (3, None), (4, ""), (5, "two, THREE; four"), (6, "never seen at all"), (2, "one"), (7, " ".join(words[20:33]))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    expected = sorted(brute.contaminated(rows, items))
    assert got(decontam.contamination(docs, bench)) == expected
    assert got(decontam.contamination(none, bench)) == []
    assert got(decontam.contamination(docs, bench.limit(0))) == sorted(brute.contaminated(rows, []))
    clean = decontam.drop_contaminated(docs, bench)
    assert clean.columns == docs.columns and {r.doc_id for r in clean.collect()} == {r[0] for r in expected if not r[5]}


def test_contamination_in_blocks(spark, docs, rows, monkeypatch):
    monkeypatch.setattr(decontam, "BLOCK_BYTES", 100)
    words = rows[11][1].split()
    items = [(i, " ".join(words[i : i + 20])) for i in range(0, 40, 5)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert got(decontam.contamination(docs, bench)) == sorted(brute.contaminated(rows, items))


def test_part_cache_is_the_library(word_tokenizer, sf_docs):
    from cohesion.llm.word_cache import PartCounter, PartEncoder

    odd = ["Straße, ÄÖÜ! ñandú... ªº µm İx ŉ Ǆ ﬁ e\u0301 A\u030a", "a.b c, D; don't it's 'S x'ſ", "don't<|endoftext|>x <|startoftext|>", "\u00a0x\u2003y\tz  q", "Σ ΑΣ ΑΣ. ß. ẞ", "", " ", "!!!", "日本語。テスト"]
    for capacity in (40, 500_000):
        encoder, counter = PartEncoder(word_vocabulary(), capacity), PartCounter(word_vocabulary(), capacity)
        for text in [*odd, *[t for _, t in sf_docs[:60]], *odd]:
            ids = word_tokenizer.encode(text, add_special_tokens=False).ids
            assert np.frombuffer(encoder.encode(text), dtype="<u4").tolist() == ids
            assert counter.count(text) == len(ids)


@pytest.fixture(scope="module")
def word_tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(word_vocabulary())


def test_token_counts_and_cache(spark, docs, rows, none, word_tokenizer, tmp_path):
    path = f"file://{tmp_path}/cache"
    expected = sorted(brute.token_counts(rows, word_tokenizer))
    part = docs.where("doc_id < 100")
    assert got(token_counts.count_tokens(part, word_vocabulary(), path)) == [r for r in expected if r[0] < 100]
    before = token_counts.read_cache(spark, path).count()
    assert got(token_counts.count_tokens(docs, word_vocabulary(), path)) == expected
    cached = token_counts.read_cache(spark, path)
    assert before < cached.count() == cached.select("digest").distinct().count() == len({t or "" for _, t in rows})
    token_counts.count_tokens(docs, word_vocabulary(), path)
    assert token_counts.read_cache(spark, path).count() == cached.count()
    assert got(token_counts.count_tokens(none, word_vocabulary(), path)) == []


def test_token_files(spark, docs, rows, none, word_tokenizer, tmp_path):
    path = f"file://{tmp_path}/files"
    token_files.write_token_files(docs, path, word_vocabulary(), shard_tokens=500)
    assert got(token_files.read_token_files(spark, path)) == sorted(brute.token_files(rows, word_tokenizer))
    token_files.write_token_files(none, f"{path}-none", word_vocabulary())
    assert got(token_files.read_token_files(spark, f"{path}-none")) == []


def test_grammar_and_random_access():
    rng = np.random.default_rng(0)
    phrase = rng.integers(2, 49_000, 9)
    docs = [np.concatenate([np.concatenate([phrase, rng.integers(2, 60, rng.integers(1, 40))]) for _ in range(20)] + [[1]]) for _ in range(30)]
    docs.append(np.array([5] * 101 + [1]))
    ids = np.concatenate(docs).astype(np.uint32)
    base, rules, expansions, rounds, symbols = token_files.compress(ids)
    assert len(rounds) >= 2 and len(symbols) < 0.8 * len(ids)
    assert (token_files.expand(symbols, rules, rounds, base) == ids).all()
    batch = token_files._shard_batch(0, 0, list(range(len(docs))), [d.astype("<u4").tobytes() for d in docs])
    shard = token_files.Shard(batch.to_pylist()[0])
    for i, d in enumerate(docs):
        assert (shard.document(i) == d).all()
    for a, b in ((0, 1), (17, 400), (len(ids) - 5, len(ids)), (40, 40)):
        assert (shard.slice(a, b) == ids[a:b]).all()


@pytest.fixture(scope="module")
def byte_encoding():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(byte_ranks(), "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_byte_bpe(docs, rows, none, byte_encoding):
    assert got(byte_bpe.round_trip(docs, byte_ranks(), BYTE_PATTERN)) == sorted(brute.byte_ids(rows, byte_encoding))
    assert got(byte_bpe.round_trip(none, byte_ranks(), BYTE_PATTERN)) == []
    back = byte_bpe.decode_ids(byte_bpe.encode_texts(docs.select("doc_id", "text"), byte_ranks(), BYTE_PATTERN), byte_ranks())
    assert {r.doc_id: bytes(r.decoded).decode() for r in back.collect()} == {i: t or "" for i, t in rows}


def test_rank_queue_on_random_bytes(byte_encoding):
    bpe = byte_bpe.ByteBPE.from_file(byte_ranks())
    rng = random.Random(1)
    pieces = ["a" * 5000, "ab" * 301, "x", "é" * 50, "the" * 77] + ["".join(rng.choice("aeinrst oh") for _ in range(rng.randrange(1, 60))) for _ in range(400)]
    pieces = [p.encode() for p in pieces]
    expected = [byte_encoding._encode_single_piece(p) for p in pieces]
    assert [x.tolist() for x in bpe.encode_pieces(pieces)] == expected
    assert [bpe.encode_single(p).tolist() for p in pieces[1:40]] == expected[1:40]


def test_rank_bitmap():
    bitmap, kept = byte_bpe.RankBitmap(50_000), set()
    rng = random.Random(2)
    for _ in range(2000):
        x = rng.randrange(50_000)
        if rng.random() < 0.6:
            bitmap.add(x)
            kept.add(x)
        elif kept:
            low = min(kept)
            assert bitmap.first() == low
            bitmap.discard(low)
            kept.discard(low)
    assert bitmap.first() == (min(kept) if kept else -1)


# -- learned operators ------------------------------------------------------------------


def test_language_id(spark, none):
    out = spark.createDataFrame(queries.op3_language_id(spark, "/root/testdata/sf0.01").collect()).join(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang"), "doc_id")
    held = out.where("held_out")
    assert held.where("lang_pred = lang").count() / held.count() > 0.97
    assert out.where("score < 0 OR score > 1").count() == 0
    assert got(language_id.predict_languages(none)) == []


def test_language_id_edges(spark):
    rows = [(i, t, l, 1.0) for i, (t, l) in enumerate([("the and of the", "en"), ("le la les une", "fr"), (None, "en"), ("", None), ("123 !!", "fr"), ("the the", None)] * 4)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, score double")
    out = {r.doc_id: r for r in language_id.predict_languages(df).collect()}
    assert all(out[i].lang_pred == "und" and out[i].score == 0 for i in range(24) if i % 6 in (2, 3, 4))
    assert all(out[i].lang_pred == "en" for i in range(24) if i % 6 in (0, 5))
    kept = language_id.keep_identified(df)
    assert kept.columns == df.columns and kept.count() == 12


def test_bundles_are_sums_of_bound_rotated_letters():
    first, second, third = language_id._rotated_letters()
    table = language_id._symbol_table()
    text = "ab c"
    symbols = [0, *table[[ord("a"), ord("b")]], 0, table[ord("c")], 0]
    grams = [symbols[i : i + 3] for i in range(4) if symbols[i + 1] + symbols[i] * symbols[i + 2] > 0]
    expected = sum(first[a] * second[b] * third[c] for a, b, c in grams)
    assert np.allclose(language_id.profiles([text])[0], expected)


def test_toxicity_learns_and_scores_whole_texts(spark):
    rng = random.Random(0)
    insults = ["grolbat", "snirkel", "vumpok"]
    rows = []
    for i in range(500):
        words = rng_text(rng, rng.randrange(10, 120), 400).split()
        toxic = int(i % 3 == 0)
        if toxic:
            for _ in range(3):
                words[rng.randrange(len(words))] = rng.choice(insults)
        rows.append((i, " ".join(words), toxic))
    long_clean = rng_text(rng, 5000, 400)
    extra = [(900, None, None), (901, "", None), (902, long_clean + " grolbat snirkel " + rng_text(rng, 3000, 400), None), (903, long_clean, None)]
    docs = spark.createDataFrame(rows + extra, "doc_id long, text string, predicted int")
    labels = spark.createDataFrame([(i, t) for i, _, t in rows], "doc_id long, toxic int")
    out = {r.doc_id: r for r in toxicity.predict_toxicity(docs, labels).collect()}
    held = [r for r in rows if out[r[0]].held_out]
    assert len(held) > 80
    assert np.mean([out[i].predicted == t for i, _, t in held]) > 0.93
    assert out[900].score == out[901].score == 0
    assert out[902].predicted == 1 and out[903].predicted == 0
    empty = toxicity.predict_toxicity(docs.limit(0), labels)
    assert empty.columns == ["doc_id", "held_out", "score", "predicted"] and empty.count() == 0
    assert toxicity.predict_toxicity(docs.where("doc_id > 890"), labels.limit(0)).where("predicted = 1").count() == 0


def test_toxicity_gradients():
    rng = np.random.default_rng(0)
    w = {k: v.astype(np.float64) for k, v in toxicity._fresh_weights(rng).items()}
    x, mask = rng.normal(size=(toxicity.WINDOW, 4, toxicity.INPUTS)), np.ones((toxicity.WINDOW, 4))
    mask[5:, 1] = 0
    x *= mask[:, :, None]
    y, weight = np.array([0, 1, 1, 0]), np.ones(4)

    def loss(weights):
        p = toxicity._sigmoid(toxicity._forward(x, mask, weights)[0])
        return -(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()

    found = toxicity._gradients(x, mask, y, weight, w)
    for name in w:
        for _ in range(2):
            at = tuple(rng.integers(n) for n in w[name].shape)
            up, down = dict(w), dict(w)
            up[name], down[name] = w[name].copy(), w[name].copy()
            up[name][at] += 1e-3
            down[name][at] -= 1e-3
            assert abs((loss(up) - loss(down)) / 2e-3 - found[name][at]) < 2e-4


def test_window_starts_cover_and_overlap():
    for n in (0, 1, 32, 33, 48, 100, 1000):
        starts = toxicity.window_starts(n)
        covered = {i for s in starts for i in range(s, min(n, s + toxicity.WINDOW))}
        assert covered == set(range(n))


# -- pages ---------------------------------------------------------------------------


@pytest.mark.parametrize(
    "page, text",
    [
        (None, ""), ("", ""), ("<html><head><title>t</title></head></html>", ""), ("just text, without any markup around it", "just text, without any markup around it"),
        ("<nav><a href=x>Home</a></nav><article><h1>T</h1><p>Body &amp; more&nbsp;text.<p>Second <b>bold</b> one.</article><footer>&copy; site</footer>", "T Body & more text. Second bold one."),
        ("<body><header>Site</header><div id='sidebar'><p>Other story here.</p></div><main><p>Story.</p><div class='comments'><p>I liked this a lot, thanks for it!</p></div><p>End of it.</p></main>", "Story. End of it."),
        ("<script>if (a < b) { x = '<p>no</p>' }</script><p>Yes, this is it.</p><style>p{}</style><form><label>Name</label></form>", "Yes, this is it."),
        ("<p>one<br>two</p><!-- <p>hidden</p> --><div class='ad'>Buy now!</div><div style='display:none'>secret</div>", "one two"),
        ("<p>broken <b>tags <i>here</p><p>and &lt;escaped&gt; &#233;&#x41;", "broken tags here and <escaped> éA"),
    ],
)
def test_main_text(page, text):
    assert html_text.main_text(page) == text


def test_minimum_cut_is_minimal():
    rng = random.Random(5)
    for _ in range(40):
        n = rng.randrange(1, 8)
        source, sink = [rng.randrange(10) for _ in range(n)], [rng.randrange(10) for _ in range(n)]
        edges = [(a, b, float(rng.randrange(1, 6))) for a in range(n) for b in range(a) if rng.random() < 0.5]

        def cost(side):
            return sum(sink[i] if side[i] else source[i] for i in range(n)) + sum(w for a, b, w in edges if side[a] != side[b])

        best = min(cost([bool(m >> i & 1) for i in range(n)]) for m in range(1 << n))
        assert abs(cost(html_text.minimum_cut([float(x) for x in source], [float(x) for x in sink], edges)) - best) < 1e-6


def test_extract_pages(spark):
    df = spark.createDataFrame([(1, "u", None, "x"), (1, "u", "<p>a b</p>", "y"), (2, None, "<p>é</p>", "z")], "page_id long, url string, html string, text string")
    assert {tuple(r) for r in html_text.extract_pages(df).collect()} == {(1, "u", "", 0), (1, "u", "a b", 3), (2, None, "é", 1)}
    assert html_text.extract_pages(df.limit(0)).count() == 0
