"""Language identification with hyperdimensional profiles.

Each letter has a random vector of +1 and -1.  The vector of an n-gram is the product
(binding) of its letters' vectors, each rotated (permuted) by its place; a text's
profile is the sum (bundle) of its n-grams' vectors, and a language's prototype is the
bundle of its training texts' profiles.  A text gets the language whose prototype has the
largest cosine with its profile.

Letters are folded to lower case; A-Z have symbols of their own, other letters share the
rest of the ``SYMBOLS`` by a fixed hash, and runs of other characters are one boundary.
Whole texts are profiled, in groups of documents, by one matrix product over the
n-grams that occur in the group.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cohesion.llm.columns import add_columns, arrow_map

DIMENSIONS = 512
SYMBOLS = 64
GROUP_CHARS = 1 << 19
GROUP_DOCS = 64
#: Training texts a language, chosen by a hash of the row; a documented bound of the fit.
TRAIN_PER_LANGUAGE = 3000
UNKNOWN = "und"

_PREDICTION = T.StructType([T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])


@lru_cache(1)
def _symbol_table() -> np.ndarray:
    """Symbol of each code point: 0 for what is not a letter."""
    table = np.zeros(0x110000, dtype=np.uint8)
    for point in range(0x110000):
        if 0xD800 <= point < 0xE000 or not chr(point).isalpha():
            continue
        low = ord(chr(point).lower()[0])
        table[point] = low - 96 if 97 <= low <= 122 else 27 + (low * 2654435761 >> 7) % (SYMBOLS - 27)
    return table


@lru_cache(1)
def _rotated_letters() -> np.ndarray:
    """[place, symbol, dimension]: letter vectors rotated by their place in the trigram."""
    letters = np.random.default_rng(977).choice(np.array([-1, 1], dtype=np.float32), size=(SYMBOLS, DIMENSIONS))
    return np.stack([np.roll(letters, 2 - place, axis=1) for place in range(3)])


def _groups(texts: list[str | None]) -> Iterator[list[str]]:
    group, size = [], 0
    for text in texts:
        group.append(text or "")
        size += len(group[-1])
        if size >= GROUP_CHARS or len(group) == GROUP_DOCS:
            yield group
            group, size = [], 0
    if group:
        yield group


def _profile_group(texts: list[str]) -> np.ndarray:
    """Profiles of a few texts, one row each; zero for a text without letters."""
    codes = np.frombuffer((" " + "  ".join(texts) + " ").encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    symbols = _symbol_table()[codes]
    lengths = np.array([len(t) for t in texts], dtype=np.int64) + 2
    doc = np.repeat(np.arange(len(texts)), lengths)
    keep = np.ones(len(symbols), dtype=bool)
    keep[1:] = (symbols[1:] != 0) | (symbols[:-1] != 0) | (doc[1:] != doc[:-1])
    symbols, doc = symbols[keep].astype(np.int32), doc[keep]
    if len(symbols) < 3:
        return np.zeros((len(texts), DIMENSIONS), dtype=np.float32)
    gram = (symbols[:-2] * SYMBOLS + symbols[1:-1]) * SYMBOLS + symbols[2:]
    inside = (doc[:-2] == doc[2:]) & (symbols[1:-1] + symbols[:-2] * symbols[2:] > 0)
    gram, owner = gram[inside], doc[:-2][inside]
    seen = np.zeros(SYMBOLS**3, dtype=bool)
    seen[gram] = True
    columns = np.flatnonzero(seen)
    place = np.cumsum(seen, dtype=np.int32) - 1
    counts = np.bincount(owner * len(columns) + place[gram], minlength=len(texts) * len(columns)).reshape(len(texts), len(columns))
    first, second, third = _rotated_letters()
    vectors = first[columns // SYMBOLS**2] * second[columns // SYMBOLS % SYMBOLS]
    vectors *= third[columns % SYMBOLS]
    return counts.astype(np.float32) @ vectors


def profiles(texts: list[str | None]) -> np.ndarray:
    """Profiles of texts, row by row."""
    rows = [_profile_group(group) for group in _groups(texts)]
    return np.concatenate(rows) if rows else np.zeros((0, DIMENSIONS), dtype=np.float32)


def _unit(x: np.ndarray) -> np.ndarray:
    norm = np.linalg.norm(x, axis=1, keepdims=True)
    return np.divide(x, norm, out=np.zeros_like(x), where=norm > 0)


def fit_prototypes(train: DataFrame, lang_col: str = "lang", text_col: str = "text", id_col: str = "doc_id", per_language: int = TRAIN_PER_LANGUAGE) -> tuple[list[str], np.ndarray]:
    """Languages, sorted, and their prototypes.

    Languages are counted over all rows; of one with more than ``per_language`` rows
    about that many are used, those whose identifiers hash lowest.  Each partition sends
    one vector a language, so the driver gets (languages x partitions) sums at most
    combined to one row a language.
    """
    rows = train.select(F.col(f"`{lang_col}`").alias("lang"), F.col(f"`{text_col}`").alias("text"), F.col(f"`{id_col}`").alias("id")).where("lang IS NOT NULL AND text IS NOT NULL")
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return [], np.zeros((0, DIMENSIONS), dtype=np.float32)
    share = F.create_map(*[F.lit(x) for lang, n in sizes.items() for x in (lang, min(1.0, per_language / n))])
    chosen = rows.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < share[F.col("lang")] * (1 << 30)).select("lang", "text")

    def bundle(batches):
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = np.array(batch.column(0).to_pylist(), dtype=object)
            unit = _unit(profiles(batch.column(1).to_pylist()))
            for lang in set(langs):
                sums[lang] = sums.get(lang, 0) + unit[langs == lang].sum(axis=0, dtype=np.float64)
        at = np.arange(DIMENSIONS, dtype=np.int32)
        for lang, total in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([lang] * DIMENSIONS), pa.array(at), pa.array(np.round(total * 1e6).astype(np.int64))], names=["lang", "at", "x"])

    sums = arrow_map(chosen, bundle, "lang string, at int, x long").groupBy("lang", "at").agg(F.sum("x").alias("x")).collect()
    names = sorted({r["lang"] for r in sums})
    out = np.zeros((len(names), DIMENSIONS), dtype=np.float32)
    place = {name: i for i, name in enumerate(names)}
    for r in sums:
        out[place[r["lang"]], r["at"]] = r["x"]
    return names, _unit(out)


def identify(docs: DataFrame, model: tuple[list[str], np.ndarray], text_col: str = "text") -> DataFrame:
    """docs with lang_pred and score (the cosine, 0 where it is negative) added.

    A null text, one without letters, or any text if no language was learned, is ``und``
    with score 0.  Ties go to the first language in order.  Columns of docs with one of
    the added names are replaced.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    column = docs.columns.index(text_col)

    def make():
        names, prototypes = shared.value

        def step(batch: pa.RecordBatch) -> list[pa.Array]:
            if not names:
                return [pa.array([UNKNOWN] * batch.num_rows), pa.array(np.zeros(batch.num_rows))]
            preds, scores = [], []
            texts = batch.column(column)
            for low in range(0, len(texts), 512):
                found = profiles(texts.slice(low, 512).to_pylist())
                cosine = _unit(found) @ prototypes.T
                best = cosine.argmax(axis=1)
                known = found.any(axis=1)
                preds += [names[b] if k else UNKNOWN for b, k in zip(best, known)]
                scores += np.where(known, np.clip(cosine[np.arange(len(best)), best], 0, 1), 0).astype(float).tolist()
            return [pa.array(preds, type=pa.string()), pa.array(scores, type=pa.float64())]

        return step

    return add_columns(docs, _PREDICTION, make)


def fold(id_col: str, folds: int) -> Column:
    """crc32 of the decimal identifier modulo ``folds``."""
    return F.crc32(F.col(f"`{id_col}`").cast("string").cast("binary")) % folds


def predict_languages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score; learned from the other folds."""
    held = F.coalesce(fold(id_col, 3) == 1, F.lit(False))
    model = fit_prototypes(docs.where(~held), lang_col, text_col, id_col)
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), held.alias("held_out"), F.col(f"`{text_col}`").alias("text"))
    return identify(rows, model).select("doc_id", "held_out", "lang_pred", "score")


def keep_identified(docs: DataFrame, least: float = 0.02) -> DataFrame:
    """The documents whose language is identified, with their columns.

    Rejected are texts without a letter and those whose best cosine is below ``least``:
    letters without the n-grams of any learned language.
    """
    held = F.coalesce(fold("doc_id", 3) == 1, F.lit(False))
    model = fit_prototypes(docs.where(~held))
    prefixed = docs.select(*[F.col(f"`{c}`").alias(f"d_{c}") for c in docs.columns])
    found = identify(prefixed, model, "d_text").where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least))
    return found.select(*[F.col(f"`d_{c}`").alias(c) for c in docs.columns])
