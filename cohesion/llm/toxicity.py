"""Toxicity by a bidirectional gated recurrent network with attention pooling.

A step of the network reads one word through word inputs and character inputs.  Word
inputs are a learned embedding of the word and how far it leans to the toxic label in the
training texts.  Character inputs are the mean of learned embeddings of the byte n-grams
inside the word, and the mean and the largest of the leans of these n-grams; so a word
never seen is still read by its letters.  Words and n-grams are looked up in hashed tables.
The network reads overlapping windows of ``WINDOW`` words in both directions, an attention
layer pools the states, and a text's score is that of its worst window.  Whole texts are
scored.

Training is plain numpy on at most ``TRAIN_TEXTS`` labelled texts a label, chosen by a
hash of the identifier; both figures are parameters of the fit.  Embeddings and network
learn together by backpropagation through time.  The leans a training text sees come from
tables learned without it (two halves cross over).  Labels mark texts, not windows: of a
toxic text all windows are kept and the one that looks worst so far counts as toxic; of a
clean text the worst and some random ones count as clean.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cohesion.llm import wordhash
from cohesion.llm.columns import add_columns
from cohesion.llm.language_id import fold

WINDOW, STRIDE = 32, 16
HIDDEN = 8
NGRAMS = (3, 4, 5)
#: Width of the learned embeddings of words and of character n-grams, and bits of their tables.
EMBED = 4
EMBED_BITS = 15
LEANS = 2 + 2 * len(NGRAMS)
INPUTS = LEANS + 2 * EMBED
WORD_BITS, GRAM_BITS = 19, 18
#: Buckets within so many deviations of no lean are taken for chance.
NOISE = 4.0
TRAIN_TEXTS = 1500
TRAIN_CHARS = 12_000_000
EPOCHS = 40
#: Embeddings learn in the first epochs only, in small steps; the network goes on with them fixed.
EMBED_EPOCHS = 3
EMBED_RATE, DECAY = 0.02, 0.1
THRESHOLD = 0.3
#: Windows scored at once.
BATCH = 1024


@dataclass
class Model:
    words: np.ndarray
    grams: np.ndarray
    weights: dict[str, np.ndarray]


@dataclass
class _Text:
    """Distinct words of a chunk: buckets, n-grams with the word they lie in, and which word stands where."""

    bounds: np.ndarray
    hashes: np.ndarray
    place: np.ndarray
    length: np.ndarray
    word: np.ndarray
    gram: list[np.ndarray]
    home: list[np.ndarray]


def _buckets(words: wordhash.Words) -> _Text:
    """Buckets of the distinct words of a chunk and of the byte n-grams inside them."""
    hashes, first, place = np.unique(words.hashes, return_index=True, return_inverse=True)
    begin = words.begin[first]
    size = words.end[first] - begin
    by_eight = wordhash.lanes(words.folded)
    grams, homes = [], []
    for n in NGRAMS:
        count = np.maximum(size - n + 1, 0)
        home = np.repeat(np.arange(len(size), dtype=np.int32), count)
        start = begin[home] + np.arange(len(home)) - np.repeat(np.cumsum(count) - count, count)
        raw = ((by_eight[start] & wordhash.LANE_MASK[n]) + np.uint64(n << 56)) * np.uint64(0xD6E8FEB86659FD93)
        grams.append(((raw ^ (raw >> np.uint64(29))) * np.uint64(0x9FB21C651E98DF25) >> np.uint64(64 - GRAM_BITS)).astype(np.int32))
        homes.append(home)
    return _Text(words.bounds, hashes, place.astype(np.int32), size, (hashes >> np.uint64(64 - WORD_BITS)).astype(np.int32), grams, homes)


def _leans(text: _Text, word_table: np.ndarray, gram_table: np.ndarray) -> np.ndarray:
    """LEANS features of each distinct word."""
    out = np.zeros((len(text.word), LEANS), dtype=np.float32)
    out[:, 0] = word_table[text.word]
    for j, (gram, home) in enumerate(zip(text.gram, text.home)):
        if len(gram):
            edge = np.flatnonzero(np.diff(home, prepend=-1))
            lean = gram_table[gram]
            out[home[edge], 1 + 2 * j] = np.add.reduceat(lean, edge) / np.diff(np.append(edge, len(home)))
            out[home[edge], 2 + 2 * j] = np.maximum.reduceat(lean, edge)
    out[:, -1] = np.minimum(text.length, 20) * 0.05
    return out


def _embedding_rows(text: _Text) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of each distinct word in the word table, rows of its n-grams in the n-gram table, the word of each of these)."""
    return text.word >> (WORD_BITS - EMBED_BITS), np.concatenate(text.gram) >> (GRAM_BITS - EMBED_BITS), np.concatenate(text.home)


def _embedded(word: np.ndarray, gram: np.ndarray, home: np.ndarray, weights: dict[str, np.ndarray]) -> np.ndarray:
    """Learned inputs of each distinct word: its embedding and the mean of those of its n-grams."""
    out = np.zeros((len(word), 2 * EMBED), dtype=weights["E"].dtype)
    out[:, :EMBED] = weights["E"][word]
    count = np.maximum(1, np.bincount(home, minlength=len(word)))
    for i in range(EMBED):
        out[:, EMBED + i] = np.bincount(home, weights["G"][gram, i], minlength=len(word)) / count
    return out


def _features(text: _Text, word_table: np.ndarray, gram_table: np.ndarray, weights: dict[str, np.ndarray]) -> np.ndarray:
    """INPUTS features of each word, in order."""
    return np.concatenate([_leans(text, word_table, gram_table), _embedded(*_embedding_rows(text), weights)], axis=1)[text.place]


def _lean(present: list[np.ndarray], labels: np.ndarray, bits: int) -> np.ndarray:
    """How strongly each bucket leans to a label: the z value of its document shares beyond NOISE, bounded."""
    hit = np.zeros((2, 1 << bits))
    for buckets, label in zip(present, labels):
        hit[label, buckets] += 1
    n = np.maximum(1, np.bincount(labels, minlength=2)).astype(float)
    share = hit.sum(axis=0) / n.sum()
    spread = np.sqrt(np.maximum(share * (1 - share), 1e-12) * (1 / n[0] + 1 / n[1]))
    z = (hit[1] / n[1] - hit[0] / n[0]) / spread
    return np.tanh(np.sign(z) * np.maximum(np.abs(z) - NOISE, 0) / 6).astype(np.float32)


def _tables(docs: list[_Text], labels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    words = _lean([np.unique(d.word) for d in docs], labels, WORD_BITS)
    grams = _lean([np.unique(np.concatenate(d.gram)) for d in docs], labels, GRAM_BITS)
    return words, grams


def window_starts(n_words: int) -> np.ndarray:
    """Starts of the overlapping windows that cover a text of so many words."""
    if n_words <= WINDOW:
        return np.zeros(1 if n_words else 0, dtype=np.int64)
    starts = np.arange(0, n_words - WINDOW, STRIDE)
    return np.append(starts, n_words - WINDOW)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    out = np.tanh(0.5 * x)
    out += 1
    out *= 0.5
    return out


def _fresh_weights(rng: np.random.Generator) -> dict[str, np.ndarray]:
    weights = {}
    for side in "fb":
        weights[f"W{side}"] = rng.normal(0, 0.3, (INPUTS, 3 * HIDDEN))
        weights[f"U{side}"] = rng.normal(0, 0.3, (HIDDEN, 3 * HIDDEN))
        weights[f"c{side}"] = np.zeros(3 * HIDDEN)
    weights |= {"a": rng.normal(0, 0.3, 2 * HIDDEN), "v": rng.normal(0, 0.3, 2 * HIDDEN), "o": np.zeros(1)}
    return {k: v.astype(np.float32) for k, v in weights.items()}


def _both(array: np.ndarray) -> np.ndarray:
    """[step, 2, ...]: what each direction reads at its step, the backward one from the end."""
    return np.stack([array, array[::-1]], axis=1)


def _states(x: np.ndarray, mask: np.ndarray, w: dict[str, np.ndarray], trace: list | None = None) -> np.ndarray:
    """States [step, 2 * unit, window] of the two directions, which advance together.

    Windows lie along the last axis, so that gates are whole rows of memory.
    """
    steps, n, width = x.shape
    W, c = np.concatenate([w["Wf"], w["Wb"]], axis=1).T, np.concatenate([w["cf"], w["cb"]])
    flat = (W @ x.reshape(-1, width).T + c[:, None]).reshape(2, 3 * HIDDEN, steps, n)
    projected = np.empty((steps, 2, 3 * HIDDEN, n), dtype=flat.dtype)
    projected[:, 0], projected[:, 1] = flat[0].transpose(1, 0, 2), flat[1, :, ::-1].transpose(1, 0, 2)
    U = np.stack([w["Uf"].T, w["Ub"].T])
    masks = _both(mask[:, None, :])
    h = np.zeros((2, HIDDEN, n), dtype=projected.dtype)
    out = np.empty((steps, 2 * HIDDEN, n), dtype=projected.dtype)
    for i in range(steps):
        read, s = projected[i], U @ h
        gates = _sigmoid(read[:, : 2 * HIDDEN] + s[:, : 2 * HIDDEN])
        z, r, part, m = gates[:, :HIDDEN], gates[:, HIDDEN:], s[:, 2 * HIDDEN :], masks[i]
        candidate = np.tanh(read[:, 2 * HIDDEN :] + r * part)
        if trace is not None:
            trace.append((h, z, r, part, candidate, m))
        h = h + m * z * (candidate - h)
        out[i, :HIDDEN], out[steps - 1 - i, HIDDEN:] = h
    return out


def _forward(x: np.ndarray, mask: np.ndarray, w: dict[str, np.ndarray], trace: list | None = None):
    """Logits of windows; x is [step, window, input], mask [step, window]."""
    h = _states(x, mask, w, trace)
    attention = np.where(mask > 0, w["a"] @ h, h.dtype.type(-1e9))
    attention = np.exp(attention - attention.max(axis=0))
    attention /= attention.sum(axis=0)
    pooled = np.einsum("tn,thn->hn", attention, h)
    return w["v"] @ pooled + w["o"][0], h, attention, pooled


def _gradients(x, mask, y, weight, w, inputs: bool = True) -> dict[str, np.ndarray]:
    """Gradients of the weighted logistic loss by backpropagation through time; "x" (if ``inputs``) is that of the inputs."""
    trace: list = []
    steps, n, width = x.shape
    logit, h, attention, pooled = _forward(x, mask, w, trace)
    d_logit = ((_sigmoid(logit) - y) * weight / weight.sum()).astype(h.dtype)
    grad = {"v": pooled @ d_logit, "o": d_logit.sum(keepdims=True)}
    d_pooled = w["v"][:, None] * d_logit
    d_att = np.einsum("hn,thn->tn", d_pooled, h)
    d_score = attention * (d_att - (attention * d_att).sum(axis=0))
    grad["a"] = np.einsum("tn,thn->h", d_score, h)
    d_h = attention[:, None] * d_pooled + d_score[:, None] * w["a"][:, None]
    U = np.stack([w["Uf"], w["Ub"]])
    dU, d_state = np.zeros_like(U), np.zeros((2, HIDDEN, n), dtype=h.dtype)
    d_s, d_read = np.empty((2, 3 * HIDDEN, n), dtype=h.dtype), np.empty((steps, 2, 3 * HIDDEN, n), dtype=h.dtype)
    for i, (before, z, r, part, candidate, m) in zip(range(steps - 1, -1, -1), reversed(trace)):
        d_new = d_state + np.stack([d_h[i, :HIDDEN], d_h[steps - 1 - i, HIDDEN:]])
        d_seen = d_new * m
        d_c = d_seen * z * (1 - candidate * candidate)
        d_s[:, :HIDDEN] = d_seen * (candidate - before) * z * (1 - z)
        d_s[:, HIDDEN : 2 * HIDDEN] = d_c * part * r * (1 - r)
        d_read[i, :, : 2 * HIDDEN], d_read[i, :, 2 * HIDDEN :] = d_s[:, : 2 * HIDDEN], d_c
        d_s[:, 2 * HIDDEN :] = d_c * r
        dU += before @ d_s.transpose(0, 2, 1)
        d_state = d_new * (1 - m * z) + U @ d_s
    d_proj = np.concatenate([d_read[:, 0].transpose(1, 0, 2), d_read[::-1, 1].transpose(1, 0, 2)]).reshape(6 * HIDDEN, steps * n)
    dW, dc = (d_proj @ x.reshape(-1, width)).T, d_proj.sum(axis=1)
    for at, side in enumerate("fb"):
        own = slice(at * 3 * HIDDEN, (at + 1) * 3 * HIDDEN)
        grad[f"U{side}"], grad[f"W{side}"], grad[f"c{side}"] = dU[at], dW[:, own], dc[own]
    if inputs:
        grad["x"] = (d_proj.T @ np.concatenate([w["Wf"], w["Wb"]], axis=1).T).reshape(x.shape)
    return grad


@dataclass
class _Corpus:
    """Training texts laid end to end: distinct words with their leans and table rows, and windows by their starts."""

    leans: np.ndarray
    word: np.ndarray
    gram: np.ndarray
    home: np.ndarray
    first_gram: np.ndarray
    place: np.ndarray
    start: np.ndarray
    end: np.ndarray
    owner: np.ndarray
    texts: list[tuple[int, int, int]]
    fixed: np.ndarray | None = None

    def freeze(self, w: dict[str, np.ndarray]) -> None:
        """Keep the inputs of every distinct word; embeddings do not change from now on."""
        self.fixed = np.concatenate([self.leans, _embedded(self.word, self.gram, self.home, w)], axis=1).astype(np.float32)

    def inputs(self, windows: np.ndarray, w: dict[str, np.ndarray]):
        """(x, mask, and what ``scatter`` needs) of some windows."""
        at = np.arange(WINDOW)[:, None] + self.start[windows][None, :]
        mask = (at < self.end[windows][None, :]).astype(np.float32)
        if self.fixed is not None:
            return self.fixed[self.place[np.minimum(at, len(self.place) - 1)]] * mask[:, :, None], mask, None
        words, which = np.unique(self.place[np.minimum(at, len(self.place) - 1)], return_inverse=True)
        n = self.first_gram[words + 1] - self.first_gram[words]
        home = np.repeat(np.arange(len(words)), n)
        gram = self.gram[self.first_gram[words][home] + np.arange(len(home)) - np.repeat(np.cumsum(n) - n, n)]
        features = np.concatenate([self.leans[words], _embedded(self.word[words], gram, home, w)], axis=1)
        which = which.reshape(at.shape)
        return (features[which] * mask[:, :, None]).astype(np.float32), mask, (words, which, gram, home, n)

    def scatter(self, grad_x: np.ndarray, mask: np.ndarray, told) -> dict[str, np.ndarray]:
        """Gradients of the embedding tables from those of the inputs."""
        words, which, gram, home, n = told
        flat = (grad_x[:, :, LEANS:] * mask[:, :, None]).reshape(-1, 2 * EMBED)
        each = np.stack([np.bincount(which.ravel(), flat[:, i], minlength=len(words)) for i in range(2 * EMBED)], axis=1)
        out = {}
        for name, rows, values in (("E", self.word[words], each[:, :EMBED]), ("G", gram, (each[:, EMBED:] / np.maximum(1, n)[:, None])[home])):
            out[name] = np.stack([np.bincount(rows, values[:, i], minlength=1 << EMBED_BITS) for i in range(EMBED)], axis=1).astype(np.float32)
        return out


def _corpus(docs: list[_Text], leans: dict[int, np.ndarray], picked: dict[int, np.ndarray], half: np.ndarray) -> _Corpus:
    """The texts of ``leans`` with the chosen window starts of each; a word is held once for each half of the texts."""
    sizes = np.array([len(docs[i].word) for i in leans])
    words = np.cumsum(sizes) - sizes
    lengths = np.array([len(docs[i].place) for i in leans])
    base = np.cumsum(lengths) - lengths
    keys = np.concatenate([docs[i].hashes << np.uint64(1) | np.uint64(half[i]) for i in leans])
    _, first, number = np.unique(keys, return_index=True, return_inverse=True)
    number = number.astype(np.int32)
    chosen = np.zeros(len(keys), dtype=bool)
    chosen[first] = True
    grams, homes, word, seen = [], [], np.zeros(len(first), dtype=np.int32), np.zeros((len(first), LEANS), dtype=np.float32)
    for i, low, size in zip(leans, words.tolist(), sizes.tolist()):
        own, named = np.flatnonzero(chosen[low : low + size]), number[low : low + size]
        rows, gram, home = _embedding_rows(docs[i])
        mine = chosen[low : low + size][home]
        grams.append(gram[mine])
        homes.append(named[home[mine]])
        word[named[own]], seen[named[own]] = rows[own], leans[i][own]
    home = np.concatenate(homes)
    order = np.argsort(home, kind="stable")
    home = home[order]
    return _Corpus(
        seen, word, np.concatenate(grams)[order], home, np.searchsorted(home, np.arange(len(first) + 1)),
        np.concatenate([number[w : w + n][docs[i].place] for i, w, n in zip(leans, words.tolist(), sizes.tolist())]), np.concatenate([picked[i] + b for i, b in zip(leans, base)]),
        np.concatenate([np.full(len(picked[i]), b + n) for i, b, n in zip(leans, base, lengths)]), np.concatenate([np.full(len(picked[i]), i) for i in leans]), list(zip(leans, base.tolist(), lengths.tolist())),
    )


def _windows(features: np.ndarray, starts: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Inputs [step, window, input] and mask of windows of the words of ``features``."""
    at = np.arange(WINDOW)[:, None] + starts[None, :]
    mask = (at < end[None, :]).astype(np.float32)
    return features[np.minimum(at, len(features) - 1)] * mask[:, :, None], mask


def train(texts: list[str], labels: list[int], seed: int = 5) -> Model:
    """Fit the tables and the network on labelled texts."""
    rng = np.random.default_rng(seed)
    labels = np.array(labels, dtype=np.int64)
    docs = []
    for text in texts:
        parts = [_buckets(w) for w in wordhash.chunks(pa.array([text]), wordhash.ALNUM, fold=True)]
        docs.append(parts[0])
    words, grams = _tables(docs, labels) if len(docs) else (np.zeros(1 << WORD_BITS, np.float32), np.zeros(1 << GRAM_BITS, np.float32))
    weights = _fresh_weights(rng) | {name: np.zeros((1 << EMBED_BITS, EMBED), dtype=np.float32) for name in "EG"}
    if len(np.unique(labels)) < 2:
        return Model(words, grams, weights | {"v": weights["v"] * 0, "o": np.array([-6.0], np.float32) if not labels.any() else np.array([6.0], np.float32)})
    half = np.zeros(len(docs), dtype=int)
    for label in (0, 1):
        own = np.flatnonzero(labels == label)
        half[own[1::2]] = 1
    leans, picked = {}, {}
    for side in (0, 1):
        others = np.flatnonzero(half != side)
        tables = _tables([docs[i] for i in others], labels[others])
        for i in np.flatnonzero(half == side).tolist():
            if not len(docs[i].place):
                continue
            leans[i] = _leans(docs[i], *tables)
            starts = window_starts(len(docs[i].place))
            if labels[i] == 0:  # clean texts are clean throughout: their worst windows and plain ones
                sums = leans[i][docs[i].place][:, :-1].sum(axis=1)
                at = np.minimum(starts[:, None] + np.arange(WINDOW)[None, :], len(sums) - 1)
                worst = np.argsort(-np.sort(sums[at], axis=1)[:, -3:].sum(axis=1), kind="stable")[:8]
                starts = starts[np.union1d(worst, rng.choice(len(starts), min(6, len(starts)), replace=False))]
            picked[i] = starts
    corpus = _corpus(docs, leans, picked, half)
    owner = corpus.owner
    y = labels[owner]
    first, second = ({k: np.zeros_like(v) for k, v in weights.items()} for _ in range(2))
    step = 0
    clean, toxic = np.flatnonzero(y == 0), np.flatnonzero(y == 1)
    epochs = max(EPOCHS, min(8 * EPOCHS, 200_000 // max(1, len(clean) + len(np.unique(owner[toxic])))))
    kept = list(leans)
    del docs, leans, picked
    worst_first = corpus.leans[:, :-1].sum(axis=1)[corpus.place]
    look = np.array([np.sort(worst_first[s : min(s + WINDOW, e)])[-3:].sum() for s, e in zip(corpus.start.tolist(), corpus.end.tolist())])
    for epoch in range(epochs):
        if epoch == EMBED_EPOCHS:
            corpus.freeze(weights)
        if epoch >= 3 and epoch % 4 == 3:  # what each window of a toxic text looks like by now
            look[toxic] = _logits(corpus, toxic, weights)
        best = np.full(len(labels), -np.inf)
        np.maximum.at(best, owner[toxic], look[toxic])
        use = np.concatenate([clean, toxic[look[toxic] >= best[owner[toxic]]]])
        balance = np.where(y == 1, 1.0 / max(1, (y[use] == 1).sum()), 1.0 / max(1, len(clean))).astype(np.float32)
        for part in np.array_split(rng.permutation(use), max(1, len(use) // 512)):
            step += 1
            x, mask, told = corpus.inputs(part, weights)
            grads = _gradients(x, mask, y[part], balance[part], weights, inputs=told is not None)
            if told is not None:
                grads |= corpus.scatter(grads.pop("x"), mask, told)
            rate = 0.02 * (0.1 if epoch > 0.8 * epochs else 1)
            for k, g in grads.items():
                g = np.clip(g, -1, 1)
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.99 * second[k] + 0.01 * g * g
                change = rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.99**step)) + 1e-6)
                if k in "EG":  # rare rows have few examples: small steps, and unused ones fade
                    weights[k] = (weights[k] * (1 - DECAY * rate) - EMBED_RATE * change).astype(np.float32)
                else:
                    weights[k] = (weights[k] - change).astype(np.float32)
    corpus.freeze(weights)
    worst = _worst(corpus, weights)
    scale, shift = _calibration(worst, labels[kept])
    weights |= {"v": (weights["v"] * scale).astype(np.float32), "o": (weights["o"] * scale + shift).astype(np.float32)}
    return Model(words, grams, weights)


def _logits(corpus: _Corpus, windows: np.ndarray, weights: dict[str, np.ndarray]) -> np.ndarray:
    return np.concatenate([_forward(*corpus.inputs(part, weights)[:2], weights)[0] for part in np.array_split(windows, -(-len(windows) // BATCH))])


def _worst(corpus: _Corpus, weights: dict[str, np.ndarray]) -> np.ndarray:
    """Largest logit among all windows of each text of the corpus."""
    starts = [window_starts(n) for _, _, n in corpus.texts]
    text = np.repeat(np.arange(len(starts)), [len(s) for s in starts])
    low = np.array([low for _, low, _ in corpus.texts])
    every = replace(corpus, start=np.concatenate(starts) + low[text], end=(low + [n for _, _, n in corpus.texts])[text])
    worst = np.full(len(starts), -np.inf)
    np.maximum.at(worst, text, _logits(every, np.arange(len(text)), weights))
    return worst


def _calibration(worst: np.ndarray, labels: np.ndarray, odds: float = 20.0) -> tuple[float, float]:
    """Scale and shift that turn the worst window's logit into a text's logit (logistic fit).

    Clean texts weigh ``odds`` times as much as toxic ones together.
    """
    n = np.maximum(1, np.bincount(labels, minlength=2))
    weight = np.where(labels == 1, 1.0 / n[1], odds / n[0])
    x = np.stack([worst / 5, np.ones_like(worst)], axis=1)
    theta = np.array([1.0, -1.0])
    for _ in range(60):
        p = _sigmoid(x @ theta)
        gradient = x.T @ (weight * (p - labels)) + 0.01 * np.array([theta[0], 0.0])
        hessian = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag([0.01, 1e-6])
        step = np.linalg.solve(hessian, gradient)
        theta = theta - step / max(1.0, np.abs(step).max())
    return max(theta[0], 0.05) / 5, theta[1]


def score_column(column: pa.Array, model: Model) -> np.ndarray:
    """Worst-window score of every text of a column; a text without words scores 0."""
    out = np.zeros(len(column))
    w = model.weights
    for words in wordhash.chunks(column, wordhash.ALNUM, fold=True):
        if not len(words.hashes):
            continue
        features = _features(_buckets(words), model.words, model.grams, w)
        low, n = words.bounds[:-1], np.diff(words.bounds)
        starts = [window_starts(k) for k in n.tolist()]
        doc = np.repeat(np.arange(len(n)), [len(s) for s in starts])
        start = np.concatenate(starts) + low[doc]
        end = low[doc] + n[doc]
        worst = np.full(len(n), -np.inf, dtype=np.float32)
        for at in range(0, len(start), BATCH):
            x, mask = _windows(features, start[at : at + BATCH], end[at : at + BATCH])
            np.maximum.at(worst, doc[at : at + BATCH], _forward(x, mask, w)[0])
        out[words.first_row : words.first_row + len(n)] = np.where(n > 0, _sigmoid(worst.astype(float)), 0.0)
    return np.clip(np.nan_to_num(out), 0, 1)


def fit(labelled: DataFrame, per_label: int = TRAIN_TEXTS, max_chars: int = TRAIN_CHARS) -> Model:
    """Model from rows (id, text, label): per label the ``per_label`` texts whose identifiers hash lowest.

    The driver gets at most ``max_chars`` characters of each label: in hash order a text
    that would pass the bound is left out and later ones that fit are still taken.  A first
    text that is longer than the bound by itself is learned from up to the bound.
    """
    texts, labels = [], []
    for label in (0, 1):
        rows = labelled.where((F.col("label") == label) & F.col("text").isNotNull())
        ids = rows.select("id", F.length("text").alias("n")).orderBy(F.xxhash64("id"), "id").limit(per_label)
        chosen, size, listed = [], 0, ids.collect()
        for r in listed:
            if size + r["n"] <= max_chars:
                size += r["n"]
                chosen.append(r["id"])
        chosen = chosen or [r["id"] for r in listed[:1]]
        if not chosen:
            continue
        wanted = F.broadcast(labelled.sparkSession.createDataFrame([(i,) for i in chosen], "id long"))
        for r in sorted(rows.join(wanted, "id", "left_semi").select("id", F.left("text", F.lit(max_chars)).alias("text")).collect()):
            texts.append(r["text"])
            labels.append(label)
    return train(texts, labels)


_SCORED = T.StructType([T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])


def score_texts(docs: DataFrame, model: Model, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """docs with score and predicted added (columns of these names are replaced).

    A null text and one without words score 0; rows are independent.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    column = docs.columns.index(text_col)

    def make():
        def step(batch: pa.RecordBatch) -> list[pa.Array]:
            scores = score_column(batch.column(column), shared.value)
            return [pa.array(scores), pa.array((scores >= threshold).astype(np.int32))]

        return step

    return add_columns(docs, _SCORED, make)


def predict_toxicity(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted.

    Labels are learned from the documents of the other folds only.  A document with
    several labels counts as toxic if one says so; without labels every score is that of
    an untrained network that calls all texts clean.
    """
    key = F.col(f"`{id_col}`").cast("long")
    held = F.coalesce(fold(id_col, 4) == 2, F.lit(False))
    known = labels.select(key.alias("id"), F.col(f"`{label_col}`").cast("int").alias("label")).where("id IS NOT NULL AND label IN (0, 1)").groupBy("id").agg(F.max("label").alias("label"))
    known = known.where(fold("id", 4) != 2)
    texts = docs.select(key.alias("id"), F.col(f"`{text_col}`").alias("text"))
    model = fit(_training_rows(texts, known))
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), held.alias("held_out"), F.col(f"`{text_col}`").alias("text"))
    return score_texts(rows, model).select("doc_id", "held_out", "score", "predicted")


def _training_rows(texts: DataFrame, known: DataFrame, per_label: int = TRAIN_TEXTS) -> DataFrame:
    """Labelled texts that ``fit`` may choose: the labels come first, so few texts travel."""
    first = [known.where(F.col("label") == label).orderBy(F.xxhash64("id"), "id").limit(2 * per_label) for label in (0, 1)]
    return texts.join(F.broadcast(first[0].unionByName(first[1])), "id")
