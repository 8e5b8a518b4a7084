"""Language identification with string kernels.

Kernel: the blended-spectrum presence kernel.  A text is lower-cased, its
characters are folded onto a small alphabet learned from the training rows
(everything that is no frequent letter becomes one break sign), and it is
represented by the set of distinct n-grams of 1 to 3 folded characters; k(x, y)
is the size of the intersection over the geometric mean of the two set sizes.

Classifier: Nyström features from landmark rows (kernel against the landmarks
times the inverse root of the landmark kernel), then one kernel ridge
regression per language against the rest, solved in closed form.  Scoring is
two matrix products for a batch of documents: presence by landmarks, kernels
by weights.

Training reads a bounded sample of labelled rows, at most ``per_class`` rows
of each language and ``MOST_ROWS`` in all, taken in the order of a hash of their
id; only packed n-gram sets of a fixed size (14 KB each) reach the driver, which
unpacks 256 at a time.  Scoring reads every whole text, in
blocks of bounded size.

A score says which language fits best, not that one fits: without an intercept a
text that resembles nothing scores near the border.  What a text has of its best
language is measured beside it, on request: the share of its letters that the
alphabet holds and the share of its three-grams with two letters or more that
the training rows of that language know (at least one row in ``KNOWN_ROWS``),
by occurrence, so that it does not depend on the length, multiplied, since an
unknown letter also hides its three-grams.  ``FREE_GRAMS`` three-grams count as
known in every text, since a few words say little against it.

Defined results: null texts and texts without any letter are ``und`` with
score 0; repeated rows are scored alike; an empty training set makes every
text ``und``; columns of the input stay, except those named like a result
column.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, blocks, column_bytes, give_back, pass_through, table, with_schema

#: Folded alphabet (with the break sign 0); the gram space has A + A^2 + A^3 cells.
ALPHABET = 48
PER_CLASS, LANDMARKS_PER_CLASS, RIDGE = 400, 40, 1e-2
#: A three-gram is known to a language if one of so many of its training rows holds it: rare debris in the rows is not.
KNOWN_ROWS, FREE_GRAMS = 100, 5
#: Bounds of the driver's memory: rows and landmarks of all languages together, which share them equally, and languages
#: (a fit with more raises an error, none is left out).
MOST_ROWS, MOST_LANDMARKS, MOST_LANGUAGES = 8_000, 800, 200


@dataclass
class LanguageModel:
    fold: np.ndarray  # code point below 65536 -> folded character
    grams: np.ndarray  # cells of the gram space that occur in a landmark
    landmarks: np.ndarray  # grams x landmarks, 0/1 float32
    sizes: np.ndarray  # set size of each landmark
    weights: np.ndarray  # landmarks x languages: inverse root times ridge solution
    languages: list[str]
    known: np.ndarray  # languages x gram space, packed bits: grams that the language's rows know


@cache
def _alphabetic() -> np.ndarray:
    """Whether each code point is a letter."""
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), np.bool_, 0x110000)


def _code_points(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of UTF-8 bytes and the byte at which each starts."""
    start = np.flatnonzero((data & 0xC0) != 0x80)
    b = data[start].astype(np.uint32)
    pad = np.concatenate([data, np.zeros(3, np.uint8)]).astype(np.uint32)
    one, two, three = pad[start + 1] & 63, pad[start + 2] & 63, pad[start + 3] & 63
    cp = np.where(b < 0x80, b, np.where(b < 0xE0, (b & 31) << 6 | one, np.where(b < 0xF0, (b & 15) << 12 | one << 6 | two, (b & 7) << 18 | one << 12 | two << 6 | three)))
    return cp, start


def _presence(data: np.ndarray, offsets: np.ndarray, fold: np.ndarray) -> np.ndarray:
    """documents x gram space, True where the n-gram occurs."""
    n, a = len(offsets) - 1, ALPHABET
    out = np.zeros((n, a + a * a + a**3), np.bool_)
    base = int(offsets[0])
    cp, start = _code_points(data[base : int(offsets[-1])])
    if not len(cp):
        return out
    doc = np.repeat(np.arange(n), np.diff(np.searchsorted(start, offsets - base)))
    c = fold[np.minimum(cp, len(fold) - 1)].astype(np.int64)
    keep = np.ones(len(c), np.bool_)  # runs of break signs count as one
    keep[1:] = (c[1:] > 0) | (c[:-1] > 0) | (doc[1:] != doc[:-1])
    c, row = c[keep], doc[keep] * out.shape[1]
    flat = out.reshape(-1)
    flat[row + c] = True
    if len(c) > 1:
        same = row[1:] == row[:-1]
        two = c[:-1] * a + c[1:]
        flat[(row[1:] + a + two)[same]] = True
        if len(c) > 2:
            flat[(row[2:] + a + a * a + two[:-1] * a + c[2:])[same[1:] & same[:-1]]] = True
    return out


def _lower_fold(letters: list[str]) -> np.ndarray:
    """Fold table: each letter and its capital map to the letter's number, the rest to 0."""
    fold = np.zeros(65536, np.uint8)
    for i, ch in enumerate(letters):
        for v in {ch, ch.upper(), ch.lower()}:
            if len(v) == 1 and ord(v) < 65535:
                fold[ord(v)] = i + 1
    return fold


def training_rows(docs: DataFrame, *, id_col: str, text_col: str, lang_col: str, per_class: int) -> DataFrame:
    """At most ``per_class`` labelled rows of each language, by a hash of the id."""
    labelled = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    ranked = labelled.select(F.col(lang_col).alias("_lang"), F.col(text_col).alias("_text"), F.pmod(F.xxhash64(F.col(id_col), F.lit(5)), F.lit(1 << 30)).alias("_rank"))
    counts = ranked.groupBy("_lang").count().limit(MOST_LANGUAGES + 1).collect()
    if len(counts) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages; fit one model for each group of languages")
    if not counts:
        return ranked.select("_lang", "_text").limit(0)
    per_class = max(1, min(per_class, MOST_ROWS // len(counts)))
    # a hash threshold leaves about three times the wanted rows; the exact cut then sorts only those
    near = F.lit(False)
    for r in counts:
        near = near | ((F.col("_lang") == r["_lang"]) & (F.col("_rank") < int(min(1.0, (3 * per_class + 50) / r["count"]) * (1 << 30))))
    w = Window.partitionBy("_lang").orderBy("_rank", F.xxhash64("_text"))
    return ranked.where(near).withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= per_class).select("_lang", "_text")


def fit(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_class: int = PER_CLASS, landmarks_per_class: int = LANDMARKS_PER_CLASS, ridge: float = RIDGE) -> LanguageModel | None:
    rows = training_rows(docs, id_col=id_col, text_col=text_col, lang_col=lang_col, per_class=per_class)

    def letters(batches):
        from collections import Counter

        for batch in batches:
            seen: Counter = Counter()
            for t in batch.column(0).to_pylist():
                seen.update(set((t or "").lower()))
            got = [(c, n) for c, n in seen.items() if c.isalpha()]
            yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in got], pa.string()), pa.array([n for _, n in got], pa.int64())], ["c", "n"])

    common = rows.select("_text").mapInArrow(letters, "c string, n bigint").groupBy("c").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "c").limit(ALPHABET - 1).collect()
    if not common:
        return None
    fold = _lower_fold([r["c"] for r in common])

    def packed(batches):
        for batch in batches:
            data, offs = column_bytes(batch, "_text")
            for i, j in blocks(offs, 1 << 20):
                for k in range(i, j, 256):
                    m = min(j, k + 256)
                    bits = np.packbits(_presence(data, offs[k : m + 1], fold), axis=1)
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(k, m - k), pa.array([r.tobytes() for r in bits], pa.binary())], ["_lang", "bits"])

    sets = rows.select("_lang", "_text").mapInArrow(packed, "_lang string, bits binary").collect()
    sets = sorted(((r["_lang"], bytes(r["bits"])) for r in sets))
    cells = ALPHABET + ALPHABET**2 + ALPHABET**3
    packed_sets = np.frombuffer(b"".join(b for _, b in sets), np.uint8).reshape(len(sets), -1)
    opened = lambda rows: np.unpackbits(packed_sets[rows], axis=1)[:, :cells]
    langs = sorted({k for k, _ in sets})
    y = np.array([langs.index(k) for k, _ in sets])
    landmarks_per_class = max(1, min(landmarks_per_class, MOST_LANDMARKS // len(langs)))
    chosen = np.concatenate([np.flatnonzero(y == c)[:: max(1, int((y == c).sum()) // landmarks_per_class)][:landmarks_per_class] for c in range(len(langs))])
    marked = opened(chosen)
    grams = np.flatnonzero(marked.any(axis=0))
    marks = marked[:, grams].T.astype(np.float32)
    sizes = np.maximum(marked.sum(axis=1), 1).astype(np.float64)
    kernel = lambda rows: (rows[:, grams].astype(np.float32) @ marks).astype(np.float64) / np.sqrt(np.maximum(rows.sum(axis=1), 1)[:, None] * sizes[None, :])
    value, vector = np.linalg.eigh(kernel(marked))
    good = value > 1e-6 * value.max()
    root = vector[:, good] / np.sqrt(value[good])
    del marked
    rows_of, z, known_by = np.bincount(y), [], np.zeros((len(langs), cells), np.int64)
    for i in range(0, len(sets), 256):
        part = opened(slice(i, i + 256))
        z.append(kernel(part) @ root)
        for c in np.unique(y[i : i + 256]):
            known_by[c] += part[y[i : i + 256] == c].sum(axis=0, dtype=np.int64)
    z = np.concatenate(z)
    # classes count alike, whatever their share of the rows
    share = 1.0 / rows_of[y]
    target = np.where(y[:, None] == np.arange(len(langs))[None, :], 1.0, -1.0)
    zz = z.T @ (z * share[:, None])
    solved = np.linalg.solve(zz + ridge * np.trace(zz) / len(zz) * np.eye(len(zz)), z.T @ (target * share[:, None]))
    known = np.packbits(known_by >= np.maximum(1, rows_of // KNOWN_ROWS)[:, None], axis=1)
    return LanguageModel(fold, grams, marks, sizes, root @ solved, langs, known)


def _score(model: LanguageModel, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best language (index) and its one-versus-rest score mapped to 0..1."""
    p = _presence(data, offsets, model.fold)
    inner = p[:, model.grams].astype(np.float32) @ model.landmarks
    k = inner / np.sqrt(np.maximum(p.sum(axis=1), 1)[:, None] * model.sizes[None, :])
    f = k @ model.weights
    best = f.argmax(axis=1)
    return best, np.clip((f[np.arange(len(f)), best] + 1) / 2, 0, 1)


def _known_share(model: LanguageModel, data: np.ndarray, offsets: np.ndarray, best: np.ndarray) -> np.ndarray:
    """Share of letters times share of three-grams that the best language of each text knows."""
    n, a = len(offsets) - 1, ALPHABET
    base = int(offsets[0])
    cp, start = _code_points(data[base : int(offsets[-1])])
    doc = np.repeat(np.arange(n), np.diff(np.searchsorted(start, offsets - base)))
    c = model.fold[np.minimum(cp, len(model.fold) - 1)].astype(np.int64)
    letter = _alphabetic()[np.minimum(cp, 0x10FFFF)]
    letters = np.bincount(doc[letter & (c > 0)], minlength=n) / np.maximum(np.bincount(doc[letter], minlength=n), 1)
    keep = np.ones(len(c), np.bool_)  # as in _presence
    keep[1:] = (c[1:] > 0) | (c[:-1] > 0) | (doc[1:] != doc[:-1])
    c, doc = c[keep], doc[keep]
    if len(c) < 3:
        return letters
    solid = c > 0
    use = (doc[2:] == doc[:-2]) & (solid[2:].astype(np.int8) + solid[1:-1] + solid[:-2] >= 2)
    doc, cell = doc[2:][use], (a + a * a + c[:-2] * a * a + c[1:-1] * a + c[2:])[use]
    hit = (model.known[best[doc], cell >> 3] >> (7 - (cell & 7)).astype(np.uint8)) & 1
    total = np.bincount(doc, minlength=n)
    return letters * (np.bincount(doc, hit, n) + FREE_GRAMS) / (total + FREE_GRAMS)


def _has_letter(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Whether each text has a letter; only texts without a-z, A-Z are looked at one by one."""
    letter = ((data | 0x20) - 97 < 26).astype(np.uint8)
    out = np.zeros(len(offsets) - 1, np.bool_)
    for i in range(len(out)):
        part = letter[offsets[i] : offsets[i + 1]]
        out[i] = bool(part.any()) or any(map(str.isalpha, data[offsets[i] : offsets[i + 1]].tobytes().decode("utf-8", "replace")))
    return out


def identify(docs: DataFrame, model: LanguageModel | None, *, text_col: str = "text", known_col: str | None = None) -> DataFrame:
    """``docs`` with lang_pred and score, and with the known share of each text in ``known_col`` if that is named."""
    schema = with_schema(docs, [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())] + ([T.StructField(known_col, T.DoubleType())] if known_col else []))
    target = arrow_schema(schema)

    def run(batches):
        for batch in batches:
            data, offs = column_bytes(batch, text_col)
            n = len(offs) - 1
            pred, score, known = np.full(n, "und", object), np.zeros(n), np.zeros(n)
            for i, j in blocks(offs, 1 << 20):
                for k in range(i, j, 128):
                    m = min(j, k + 128)
                    o = offs[k : m + 1]
                    text = _has_letter(data[o[0] : o[-1]], o - o[0])
                    if model is not None and text.any():
                        best, s = _score(model, data, o)
                        pred[k:m][text] = np.array(model.languages, object)[best[text]]
                        score[k:m][text] = s[text]
                        if known_col:
                            known[k:m][text] = _known_share(model, data, o, best)[text]
            yield pass_through(batch, target, {"lang_pred": pa.array(pred, pa.string()), "score": pa.array(score, pa.float64())} | ({known_col: pa.array(known, pa.float64())} if known_col else {}))
            give_back()

    return docs.mapInArrow(run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    model = fit(docs.where(~held_out))
    return identify(docs.select("doc_id", "text", held_out.alias("held_out")), model).select("doc_id", "held_out", "lang_pred", "score")
