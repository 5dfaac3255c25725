"""The network reads learned word and character embeddings; scores equal a plain evaluation word by word."""

from __future__ import annotations

import math
import random

import numpy as np
import pyarrow as pa

from cohesion.llm import toxicity, wordhash


def small_model() -> toxicity.Model:
    rng = np.random.default_rng(3)
    weights = toxicity._fresh_weights(rng) | {name: rng.normal(0, 0.3, (1 << toxicity.EMBED_BITS, toxicity.EMBED)).astype(np.float32) for name in "EG"}
    return toxicity.Model(rng.normal(0, 0.5, 1 << toxicity.WORD_BITS).astype(np.float32), rng.normal(0, 0.5, 1 << toxicity.GRAM_BITS).astype(np.float32), weights)


def plain_inputs(word: str, model: toxicity.Model) -> list[float]:
    (one,) = wordhash.chunks(pa.array([word]), wordhash.ALNUM, fold=True)
    text = toxicity._buckets(one)
    out = [float(model.words[text.word[0]])]
    grams = [[int(g) for g in part] for part in text.gram]
    assert [len(g) for g in grams] == [max(0, len(word.encode()) - n + 1) for n in toxicity.NGRAMS]
    for part in grams:
        out += [sum(float(model.grams[g]) for g in part) / len(part), max(float(model.grams[g]) for g in part)] if part else [0.0, 0.0]
    out.append(min(len(word.encode()), 20) * 0.05)
    out += [float(x) for x in model.weights["E"][text.word[0] >> (toxicity.WORD_BITS - toxicity.EMBED_BITS)]]
    rows = [model.weights["G"][g >> (toxicity.GRAM_BITS - toxicity.EMBED_BITS)] for part in grams for g in part]
    return out + [sum(float(r[i]) for r in rows) / max(1, len(rows)) for i in range(toxicity.EMBED)]


def plain_score(words: list[str], model: toxicity.Model) -> float:
    """Worst window by loops over steps and units."""
    w, H = model.weights, toxicity.HIDDEN
    sigmoid = lambda x: 1 / (1 + math.exp(-x))
    inputs = {x: plain_inputs(x, model) for x in set(words)}
    worst = -math.inf
    for start in toxicity.window_starts(len(words)).tolist():
        window = words[start : start + toxicity.WINDOW]
        states = [[], []]
        for side, order in (("f", window), ("b", window[::-1])):
            h = [0.0] * H
            for word in order:
                x = [sum(a * b for a, b in zip(inputs[word], w[f"W{side}"][:, j].tolist())) + float(w[f"c{side}"][j]) for j in range(3 * H)]
                s = [sum(a * b for a, b in zip(h, w[f"U{side}"][:, j].tolist())) for j in range(3 * H)]
                z, r = [sigmoid(x[j] + s[j]) for j in range(H)], [sigmoid(x[H + j] + s[H + j]) for j in range(H)]
                new = [math.tanh(x[2 * H + j] + r[j] * s[2 * H + j]) for j in range(H)]
                h = [h[j] + z[j] * (new[j] - h[j]) for j in range(H)]
                states["fb".index(side)].append(h)
        both = [f + b for f, b in zip(states[0], states[1][::-1])]
        attention = [math.exp(sum(a * b for a, b in zip(h, w["a"].tolist()))) for h in both]
        pooled = [sum(a * h[j] for a, h in zip(attention, both)) / sum(attention) for j in range(2 * H)]
        worst = max(worst, sum(a * b for a, b in zip(pooled, w["v"].tolist())) + float(w["o"][0]))
    return sigmoid(worst)


def test_scores_equal_a_plain_evaluation():
    rng, model = random.Random(1), small_model()
    texts = [[rng.choice(["a", "word", "longerword", "ünï", "x1", "toxic"]) + str(rng.randrange(5)) for _ in range(n)] for n in (1, 5, 32, 33, 70)]
    found = toxicity.score_column(pa.array([" ".join(t) for t in texts] + [None, "", "!!!"]), model)
    assert np.allclose(found[:5], [plain_score(t, model) for t in texts], atol=1e-4)
    assert found[5:].tolist() == [0, 0, 0]


def test_embedding_gradients():
    """Gradients of both tables against differences of the loss, through windows of two texts."""
    rng = np.random.default_rng(2)
    docs = [toxicity._buckets(next(iter(wordhash.chunks(pa.array([t]), wordhash.ALNUM, fold=True)))) for t in ("some words are here again some words", "other words stand there and more")]
    tables = (np.zeros(1 << toxicity.WORD_BITS, np.float32), np.zeros(1 << toxicity.GRAM_BITS, np.float32))
    corpus = toxicity._corpus(docs, {i: toxicity._leans(d, *tables) for i, d in enumerate(docs)}, {0: np.array([0, 2]), 1: np.array([0])}, np.array([0, 0]))
    w = {k: v.astype(np.float64) for k, v in toxicity._fresh_weights(rng).items()} | {k: rng.normal(0, 0.5, (1 << toxicity.EMBED_BITS, toxicity.EMBED)) for k in "EG"}
    y, weight, windows = np.array([1, 1, 0]), np.ones(3), np.arange(3)

    def loss(weights):
        x, mask, _ = corpus.inputs(windows, weights)
        p = toxicity._sigmoid(toxicity._forward(x.astype(np.float64), mask, weights)[0])
        return -(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()

    x, mask, told = corpus.inputs(windows, w)
    grads = toxicity._gradients(x.astype(np.float64), mask, y, weight, w)
    found = corpus.scatter(grads["x"], mask, told)
    for name in "EG":
        for row in np.argsort(-np.abs(found[name]).sum(axis=1))[:4]:
            up, down = dict(w), dict(w)
            up[name], down[name] = w[name].copy(), w[name].copy()
            up[name][row, 1] += 1e-2
            down[name][row, 1] -= 1e-2
            assert abs((loss(up) - loss(down)) / 2e-2 - found[name][row, 1]) < 2e-4
