"""Substring deduplication by hashing lines or paragraphs, and anchored word runs.

Each text is cut into units (lines, paragraphs, or sentences inside lines); a
unit is normalised (A-Z in lower case, runs of white space become one blank)
and hashed to 127 bits.  Digests are grouped globally, the earliest occurrence
by (document id, position) stays, and every later one is removed.  Removed
spans are kept as byte offsets into the original text.

Passages need not begin or end at a unit border.  Therefore runs of
``ANCHOR_WORDS`` words are digested beside the units, wherever they lie: of all
such runs in each stretch of ``PASSAGE_WORDS`` words the one with the least hash
(the anchor).  Which run that is depends on the words of the stretch only, so a
repeated passage of ``PASSAGE_WORDS`` words has an anchor that repeats with it
and is removed where an earlier document holds it.  What may stay of the passage
are words before its first and after its last anchor, at most ``PASSAGE_WORDS -
ANCHOR_WORDS`` on each side.

Texts are read and cut once.  A task settles the digests that repeat inside its
own block of texts, since a later occurrence there is a later one globally: so
a unit that a third of all texts hold reaches its group once for each block.
What is left meets by digest, sorted, and is read through once.

Defined results: null and empty texts have no units; a null id counts as the
smallest; rows of equal id are told apart by a hash of their text, equal rows
are one document; columns other than id and text stay in ``dedup_units``,
except those named like a result column.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, doc_key, free_names, give_back, ids_of, pass_through, table, with_schema

#: Every unit counts, and every mark is removed, unless a caller asks for longer ones.
MIN_UNIT_WORDS, MIN_RUN_WORDS = 1, 0
#: A repeated passage of PASSAGE_WORDS is found wherever it begins and ends, by runs of ANCHOR_WORDS (or min_run_words, if more).
PASSAGE_WORDS, ANCHOR_WORDS = 50, 32
#: Text bytes whose digests a task settles among themselves.
BLOCK_BYTES = 8 << 20
#: Words whose runs are hashed in one numpy step.
_STEP = 1 << 14
_CUTS = {"line": rb"\n+", "paragraph": rb"\n[ \t\r]*\n\s*", "sentence": rb"\n+|(?<=[.!?])\s+"}


def _units(text: bytes, cut) -> list[tuple[int, int]]:
    out, at = [], 0
    for m in cut.finditer(text):
        if m.start() > at:
            out.append((at, m.start()))
        at = m.end()
    if len(text) > at:
        out.append((at, len(text)))
    return out


def _powers(n: int, base: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def _thinned(at: np.ndarray, h: np.ndarray, wide: int) -> np.ndarray:
    """``at`` without those between two of the same hash that every stretch around them reaches: texts that repeat a few words have many."""
    if not (h[1:] == h[:-1]).any():
        return at
    kept: list[int] = []
    for i in range(len(at)):
        inner = kept and i + 1 < len(at) and h[i] == h[kept[-1]] == h[i + 1] and at[i + 1] - at[kept[-1]] <= wide
        if not inner:
            kept.append(i)
    return at[kept]


def _anchors(text: bytes, run: int, passage: int):
    """(position in words, byte start, byte stop, normalised words) of the anchors of ``text``."""
    from numpy.lib.stride_tricks import sliding_window_view

    b = np.frombuffer(text, np.uint8)
    solid = np.zeros(len(b) + 2, np.int8)
    solid[1:-1] = (b != 32) & ((b < 9) | (b > 13))
    edge = np.diff(solid)
    start, stop = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    wide = max(1, passage - run + 1)
    if len(start) < run + wide - 1:
        return
    # in the normalised text one blank parts the words
    plain = b" ".join(text.lower().split())
    to = np.cumsum(stop - start + 1) - 1
    of = to - (stop - start)
    base, inverse = 0x9E3779B97F4A7C15, pow(0x9E3779B97F4A7C15, -1, 1 << 64)
    picked = []
    for i in range(0, len(start) - run - wide + 2, _STEP):
        j = min(len(start), i + _STEP + run + wide - 2)
        codes = np.frombuffer(plain, np.uint8)[of[i] : to[j - 1]].astype(np.uint64) + np.uint64(1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(codes * _powers(len(codes), base))])
        a, z = of[i : j - run + 1] - of[i], to[i + run - 1 : j] - of[i]
        h = (sums[z] - sums[a]) * _powers(int(a[-1]) + 1, inverse)[a]
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        h ^= h >> np.uint64(29)
        least = np.unique(sliding_window_view(h, wide).argmin(axis=1) + np.arange(len(h) - wide + 1))
        picked.append(_thinned(least, h[least], wide) + i)
    for at in np.unique(np.concatenate(picked)).tolist():
        yield at, int(start[at]), int(stop[at + run - 1]), plain[of[at] : to[at + run - 1]]


_COLUMNS = ["hi", "lo", "doc", "h", "pos", "start", "stop", "words"]
_DIGESTS = ", ".join(f"{c} bigint" for c in _COLUMNS)


def _settled(rows: np.ndarray) -> np.ndarray:
    """Digest rows of one block in the order of their digests; later occurrences are marked (words below 0) and filed by document.

    A unit is later than any equal one before it; an anchor tells of other
    documents only, or a text that repeats a word would lose its own first run.
    """
    order = np.lexsort((rows[4], rows[3], rows[2], rows[1], rows[0]))
    rows = rows[:, order]
    late = _late(rows, None)[0]
    rows[0, late] = rows[2, late] * np.int64(0x2545F4914F6CDD1D) + rows[3, late]
    rows[7, late] = -rows[7, late]
    return rows


def _late(rows: np.ndarray, before: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Which of the sorted rows have an earlier occurrence that counts, and the first row of the last digest."""
    if before is not None:
        rows = np.concatenate((before[:, None], rows), axis=1)
    new = np.ones(rows.shape[1], np.bool_)
    new[1:] = (rows[0, 1:] != rows[0, :-1]) | (rows[1, 1:] != rows[1, :-1])
    first = np.maximum.accumulate(np.where(new, np.arange(len(new)), 0))
    other = (rows[2] != rows[2, first]) | (rows[3] != rows[3, first])
    # equal rows have equal places
    late = np.where(rows[1] & 1 == 1, other, other | (rows[4] != rows[4, first]))
    return late[0 if before is None else 1 :], rows[:, first[-1]]


def unit_digests(docs: DataFrame, id_col: str, text_col: str, unit: str, min_unit_words: int, min_run_words: int) -> DataFrame:
    """(hi, lo, doc, h, pos, start, stop, words): every unit of at least ``min_unit_words`` words, and the anchors; pos counts
    words.  Negative words: the block that holds the row has an earlier occurrence."""
    pattern, run_words = _CUTS[unit], max(min_run_words, ANCHOR_WORDS)

    def run(batches):
        import re

        import xxhash

        cut, low = re.compile(pattern), (1 << 64) - 1
        cols: list[list] = [[] for _ in _COLUMNS]

        def flush():
            rows = _settled(np.array([np.array(c, np.uint64).view(np.int64) if k < 2 else np.array(c, np.int64) for k, c in enumerate(cols)]))
            for c in cols:
                c.clear()
            return pa.RecordBatch.from_arrays([pa.array(r) for r in rows], _COLUMNS)

        size = 0
        for batch in batches:
            ids, hs = ids_of(batch, "_id").tolist(), batch.column(1).to_pylist()
            texts = batch.column(2).cast(pa.binary())
            for k, (i, h) in enumerate(zip(ids, hs)):
                text, found, pos = texts[k].as_py() or b"", [], 0
                for a, b in _units(text, cut):
                    ws = text[a:b].lower().split()
                    if len(ws) >= min_unit_words:
                        found.append((xxhash.xxh3_128_intdigest(b" ".join(ws)) & ~1, pos, a, b, len(ws)))
                    pos += len(ws)
                # the last bit tells anchors from units
                found += [(xxhash.xxh3_128_intdigest(ws) | 1, at, a, b, run_words) for at, a, b, ws in _anchors(text, run_words, PASSAGE_WORDS)]
                for d, at, a, b, n in found:
                    for c, v in zip(cols, (d >> 64, d & low, i, h, at, a, b, n)):
                        c.append(v)
                size += len(text)
                if size >= BLOCK_BYTES:
                    yield flush()
                    size = 0
            give_back()
        if cols[0]:
            yield flush()

    keyed = docs.select(*doc_key(id_col, text_col), F.col(text_col).alias("_t"))
    return keyed.mapInArrow(run, _DIGESTS)


def later_occurrences(units: DataFrame) -> DataFrame:
    """(doc, h, pos, start, stop, words) of the units and anchors that have an earlier occurrence."""

    def run(batches):
        before = None
        for batch in batches:
            rows = np.array([batch.column(k).to_numpy() for k in range(8)])
            known = rows[7] < 0
            marked = rows[:, known]
            rows = rows[:, ~known]
            if rows.shape[1]:
                late, before = _late(rows, before)
                marked = np.concatenate((marked, rows[:, late]), axis=1)
            if marked.shape[1]:
                marked[7] = np.abs(marked[7])
                yield pa.RecordBatch.from_arrays([pa.array(r) for r in marked[2:]], _COLUMNS[2:])

    ordered = units.repartition("hi").sortWithinPartitions("hi", "lo", "doc", "h", "pos")
    return ordered.mapInArrow(run, ", ".join(f"{c} bigint" for c in _COLUMNS[2:]))


def removals(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", unit: str = "line", min_unit_words: int = MIN_UNIT_WORDS, min_run_words: int = MIN_RUN_WORDS) -> DataFrame:
    """(doc, h, spans): byte spans to remove of each document that loses something, in order."""
    later = later_occurrences(unit_digests(docs, id_col, text_col, unit, min_unit_words, min_run_words))
    # a document's marks are at most its units; they are put in runs inside one row
    marks = later.groupBy("doc", "h").agg(F.array_sort(F.collect_list(F.struct("pos", "start", "stop", "words"))).alias("m"))
    kind = "array<struct<pos:bigint,start:bigint,stop:bigint,words:bigint>>"
    zero = F.struct(F.array().cast(kind).alias("done"), F.lit(None).cast("struct<pos:bigint,start:bigint,stop:bigint,words:bigint>").alias("run"))

    def closed(acc):
        return F.when(acc["run"].isNotNull() & (acc["run"]["words"] >= min_run_words), F.concat(acc["done"], F.array(acc["run"]))).otherwise(acc["done"])

    def step(acc, x):
        run = acc["run"]
        joins = run.isNotNull() & (run["pos"] + run["words"] >= x["pos"])
        longer = F.struct(run["pos"].alias("pos"), F.least(run["start"], x["start"]).alias("start"), F.greatest(run["stop"], x["stop"]).alias("stop"), (F.greatest(run["pos"] + run["words"], x["pos"] + x["words"]) - run["pos"]).alias("words"))
        return F.struct(F.when(joins, acc["done"]).otherwise(closed(acc)).alias("done"), F.when(joins, longer).otherwise(x).alias("run"))

    runs = F.aggregate("m", zero, step, closed)
    return marks.select("doc", "h", F.transform(runs, lambda r: F.struct(r["start"].alias("start"), r["stop"].alias("stop"), r["words"].alias("words"))).alias("spans")).where(F.size("spans") > 0)


def dedup_units(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` with kept_text and removed_spans (byte offsets into the original text)."""
    gone = removals(docs, id_col=id_col, text_col=text_col, **options)
    schema = with_schema(docs, [T.StructField("kept_text", T.StringType()), T.StructField("removed_spans", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("stop", T.LongType()), T.StructField("words", T.LongType())])))])
    target = arrow_schema(schema)
    rid, rh, doc, h, cut = free_names(docs, "_rid", "_rh", "_doc", "_dh", "_spans")
    key = doc_key(id_col, text_col)
    keyed = docs.withColumns({rid: F.coalesce(key[0].cast("bigint"), F.lit(-(2**63))), rh: key[1]})
    gone = gone.select(F.col("doc").alias(doc), F.col("h").alias(h), F.col("spans").alias(cut))
    joined = keyed.join(gone, (F.col(rid) == F.col(doc)) & (F.col(rh) == F.col(h)), "left").drop(rid, rh, doc, h)

    def run(batches):
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(text_col)).cast(pa.binary()).to_pylist()
            spans = batch.column(batch.schema.get_field_index(cut))
            kept = []
            for t, s in zip(texts, spans.to_pylist()):
                t, at, parts = t or b"", 0, []
                for x in s or ():
                    parts.append(t[at : x["start"]])
                    at = x["stop"]
                kept.append(b"".join([*parts, t[at:]]))
            yield pass_through(batch, target, {"kept_text": pa.array(kept, pa.binary()).cast(pa.string()), "removed_spans": spans})

    return joined.mapInArrow(run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    """Documents that lose a repeated paragraph or passage, with the spans that go.

    Paragraphs, not lines: short lines that many documents share by custom
    (licence lines, greetings) are the business of line deduplication.
    """
    gone = removals(table(spark, sf_dir, "documents").select("doc_id", "text"), unit="paragraph")
    text = F.array_join(F.transform("spans", lambda s: F.concat_ws(":", s["start"].cast("string"), s["stop"].cast("string"))), ",")
    total = lambda f: F.aggregate("spans", F.lit(0).cast("bigint"), f)
    return gone.select(F.col("doc").alias("doc_id"), F.size("spans").cast("bigint").alias("n_spans"), total(lambda a, s: a + s["words"]).alias("n_words"), total(lambda a, s: a + s["stop"] - s["start"]).alias("n_removed"), text.alias("spans"))
