"""Line deduplication over a sharded minimal perfect hash.

1. Each document gives the 128-bit digests of its distinct line keys (a line
   without surrounding white space, A-Z in lower case, of at least ``min_chars``
   code points).  A native aggregation counts the documents of each digest and
   finds its largest document id, combining before the shuffle, so that a line
   that a third of all documents share is a few rows.
2. Digests found in at least ``min_docs`` documents are dealt to shards by hash.
   Each shard builds a minimal perfect hash (levels of bits, a key settles on
   the first level where it collides with no other) and stores, at the key's
   index, a 64-bit fingerprint, the count and the largest id: compact arrays
   instead of a table of lines.
3. Documents probe the arrays; lines are never joined.  While all arrays
   together stay under ``array_bytes`` they are sent to every executor and the
   documents are read once more without any shuffle.  Above that, only the
   digests of lines travel, to the shard that holds their part of the arrays
   (each shard copied to ``salts`` tasks, for hot shards), and the few hits
   come back to their documents.  Both ways give the same rows.

Defined results: a null or empty text is one empty line; a null id counts as
the smallest; rows of equal id count as documents of their own but share the
"largest id" (both keep their lines); columns of the input stay, except those
named like a result column.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, cut_lineage, free_names, give_back, ids_of, pass_through, table, with_schema

MIN_CHARS, MIN_DOCS = 20, 3
SHARD_KEYS = 1 << 18
#: All arrays together are sent to every executor up to so many bytes; a key has 24 bytes of arrays, read in place, and a byte of hash.
ARRAY_BYTES, KEY_BYTES = 64 << 20, 25
SALTS = 8
_SPACE = b" \t\n\x0b\x0c\r"
_SMALLEST = -(2**63)


def _digests(text: bytes, min_chars: int) -> list[tuple[int, int] | None]:
    """For each line its digest, None for keys that are too short."""
    import xxhash

    out = []
    for line in text.split(b"\n"):
        key = line.strip(_SPACE).lower()
        if len(key) < min_chars or (len(key) < 4 * min_chars and len(key.decode("utf-8", "replace")) < min_chars):
            out.append(None)
        else:
            d = xxhash.xxh3_128_intdigest(key)
            out.append((d >> 64, d & 0xFFFFFFFFFFFFFFFF))
    return out


def _signed(values) -> np.ndarray:
    return np.array(values, np.uint64).view(np.int64)


def line_digests(docs: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    """(hi, lo, doc): the distinct line keys of each document."""

    def run(batches):
        for batch in batches:
            ids = ids_of(batch, "_id")
            hi, lo, doc = [], [], []
            for i, text in zip(ids.tolist(), batch.column(1).cast(pa.binary()).to_pylist()):
                keys = {d for d in _digests(text or b"", min_chars) if d}
                hi += [k[0] for k in keys]
                lo += [k[1] for k in keys]
                doc += [i] * len(keys)
            yield pa.RecordBatch.from_arrays([pa.array(_signed(hi)), pa.array(_signed(lo)), pa.array(np.array(doc, np.int64))], ["hi", "lo", "doc"])

    return docs.select(F.col(id_col).cast("bigint").alias("_id"), F.col(text_col).alias("_t")).mapInArrow(run, "hi bigint, lo bigint, doc bigint")


def _mix(h: np.ndarray, level: int) -> np.ndarray:
    h = (h ^ np.uint64((0x9E3779B97F4A7C15 * (level + 1)) & 0xFFFFFFFFFFFFFFFF)) * np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(32)
    return h * np.uint64(0xC4CEB9FE1A85EC53) >> np.uint64(16)


class PerfectHash:
    """Minimal perfect hash over distinct 64-bit keys: levels of bits, in words with the number of bits before each.

    A key costs about 2.6 bits of levels and as much again for the counts of words.
    """

    def __init__(self, levels: list[tuple[int, np.ndarray]]):
        self.levels, total = [], 0
        for size, words in levels:
            ones = np.bitwise_count(words).astype(np.int64)
            self.levels.append((size, words, np.cumsum(ones) - ones + total))
            total += int(ones.sum())

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        levels, rest = [], keys
        while len(rest):
            size = max(8, int(len(rest) * 1.6))
            at = (_mix(rest, len(levels)) % np.uint64(size)).astype(np.int64)
            alone = np.bincount(at, minlength=size) == 1
            padded = np.zeros(-(-size // 64) * 64, np.bool_)
            padded[:size] = alone
            levels.append((size, np.packbits(padded, bitorder="little").view(np.uint64)))
            rest = rest[~alone[at]]
        return cls(levels)

    def index(self, keys: np.ndarray) -> np.ndarray:
        """Index of each key; any number or -1 for keys outside the set."""
        out = np.full(len(keys), -1, np.int64)
        rest = np.arange(len(keys))
        for level, (size, words, before) in enumerate(self.levels):
            at = (_mix(keys[rest], level) % np.uint64(size)).astype(np.int64)
            word, bit = words[at >> 6], np.uint64(1) << (at & 63).astype(np.uint64)
            hit = (word & bit) != 0
            out[rest[hit]] = (before[at >> 6] + np.bitwise_count(word & (bit - np.uint64(1))))[hit]
            rest = rest[~hit]
            if not len(rest):
                break
        return out

    def pack(self) -> tuple[list[int], bytes]:
        return [size for size, _, _ in self.levels], b"".join(words.tobytes() for _, words, _ in self.levels)

    @classmethod
    def unpack(cls, sizes: list[int], data: bytes) -> PerfectHash:
        raw, at, levels = np.frombuffer(data, np.uint64), 0, []
        for n in sizes:
            levels.append((n, raw[at : at + -(-n // 64)]))
            at += -(-n // 64)
        return cls(levels)


class Shard:
    """Perfect hash with its fingerprint, count and largest-id arrays; keys whose first half another key has stand in a list."""

    def __init__(self, row: dict):
        self.hash = PerfectHash.unpack(list(row["sizes"]), row["bits"])
        self.prints = np.frombuffer(row["prints"], np.uint64)
        self.counts = np.frombuffer(row["counts"], np.int64)
        self.last = np.frombuffer(row["last"], np.int64)
        self.more = [tuple(map(int, r)) for r in np.frombuffer(row["more"], np.int64).reshape(-1, 3)]

    def probe(self, hi: np.ndarray, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which keys are held, and the largest id of each (0 where not held)."""
        i = self.hash.index(hi)
        held = i >= 0
        held[held] = self.prints[i[held]] == lo[held]
        last = np.zeros(len(hi), np.int64)
        last[held] = self.last[i[held]]
        for h, d, n in self.more:
            own = (hi.view(np.int64) == h) & (lo.view(np.int64) == d)
            held |= own
            last[own] = n
        return held, last


_SHARD_SCHEMA = "shard int, sizes array<bigint>, bits binary, prints binary, counts binary, last binary, more binary"


def build_shards(repeated: DataFrame, shards: int) -> DataFrame:
    """One row per shard with its packed arrays; ``repeated`` has hi, lo, n, last."""

    def build(key, group):
        hi, lo = (group.column(c).to_numpy().view(np.uint64) for c in ("hi", "lo"))
        # equal first halves with different second halves cannot share a slot: one gets it, the others are listed
        every = np.arange(len(hi))
        _, first = np.unique(hi, return_index=True)
        rest = np.setdiff1d(every, first)
        more = np.stack([hi[rest].view(np.int64), lo[rest].view(np.int64), group.column("last").to_numpy()[rest]], 1)
        hi, lo = hi[first], lo[first]
        mph = PerfectHash.build(hi)
        at = mph.index(hi)
        prints, counts, last = np.empty(len(hi), np.uint64), np.empty(len(hi), np.int64), np.empty(len(hi), np.int64)
        prints[at], counts[at], last[at] = lo, group.column("n").to_numpy()[first], group.column("last").to_numpy()[first]
        sizes, bits = mph.pack()
        return pa.table({"shard": pa.array([key[0].as_py()], pa.int32()), "sizes": pa.array([sizes], pa.list_(pa.int64())), "bits": pa.array([bits], pa.binary()), "prints": pa.array([prints.tobytes()], pa.binary()), "counts": pa.array([counts.tobytes()], pa.binary()), "last": pa.array([last.tobytes()], pa.binary()), "more": pa.array([more.tobytes()], pa.binary())})

    return repeated.withColumn("shard", F.pmod("hi", F.lit(shards)).cast("int")).groupBy("shard").applyInArrow(build, _SHARD_SCHEMA)


def _rewrite(text: bytes, drop: list[bool]) -> bytes:
    return b"\n".join(line for line, gone in zip(text.split(b"\n"), drop) if not gone)


_NEW = [T.StructField("n_lines", T.LongType()), T.StructField("n_dropped", T.LongType()), T.StructField("kept_text", T.StringType())]


def dedup_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, array_bytes: int = ARRAY_BYTES, salts: int = SALTS) -> DataFrame:
    """``docs`` with n_lines, n_dropped and kept_text."""
    spark = docs.sparkSession
    lines = line_digests(docs, id_col, text_col, min_chars)
    repeated = cut_lineage(lines.groupBy("hi", "lo").agg(F.count(F.lit(1)).alias("n"), F.max("doc").alias("last")).where(F.col("n") >= min_docs))
    n_keys = repeated.count()
    n_shards = max(1, -(-n_keys // SHARD_KEYS))
    shards = build_shards(repeated, n_shards)
    schema = with_schema(docs, _NEW)
    target = arrow_schema(schema)

    def finish(batch, texts, drops):
        kept = [t if not any(d) else _rewrite(t, d) for t, d in zip(texts, drops)]
        return pass_through(batch, target, {
            "n_lines": pa.array([len(d) for d in drops], pa.int64()),
            "n_dropped": pa.array([sum(d) for d in drops], pa.int64()),
            "kept_text": pa.array(kept, pa.binary()).cast(pa.string()),
        })

    if n_keys * KEY_BYTES <= array_bytes:
        arrays = spark.sparkContext.broadcast([r.asDict() for r in shards.toLocalIterator()])

        def probe(batches):
            held = {r["shard"]: Shard(r) for r in arrays.value}
            for batch in batches:
                ids = ids_of(batch, id_col)
                texts = [t or b"" for t in batch.column(batch.schema.get_field_index(text_col)).cast(pa.binary()).to_pylist()]
                found = [_digests(t, min_chars) for t in texts]
                flat = [(k, j, d) for k, ds in enumerate(found) for j, d in enumerate(ds) if d]
                drops = [[False] * len(ds) for ds in found]
                if flat and held:
                    hi, lo = (np.array([d[x] for _, _, d in flat], np.uint64) for x in (0, 1))
                    where = hi.view(np.int64) % n_shards
                    for s, shard in held.items():
                        pick = np.flatnonzero(where == s)
                        ok, last = shard.probe(hi[pick], lo[pick])
                        for p, m in zip(pick[ok].tolist(), last[ok].tolist()):
                            k, j, _ = flat[p]
                            drops[k][j] = m != int(ids[k])
                yield finish(batch, texts, drops)
                give_back()

        return docs.mapInArrow(probe, schema)

    def at_shard(key, left, right):
        if not right.num_rows or not left.num_rows:
            return pa.table({c: pa.array([], pa.int64()) for c in ("doc", "hi", "lo")})
        hi, lo, doc = (left.column(c).to_numpy() for c in ("hi", "lo", "doc"))
        ok, last = Shard(right.to_pylist()[0]).probe(hi.view(np.uint64), lo.view(np.uint64))
        ok &= last != doc
        return pa.table({"doc": pa.array(doc[ok]), "hi": pa.array(hi[ok]), "lo": pa.array(lo[ok])})

    probes = lines.withColumns({"shard": F.pmod("hi", F.lit(n_shards)).cast("int"), "salt": F.pmod(F.xxhash64("doc"), F.lit(salts)).cast("int")})
    copies = shards.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    hits = probes.groupBy("shard", "salt").cogroup(copies.groupBy("shard", "salt")).applyInArrow(at_shard, "doc bigint, hi bigint, lo bigint")
    rid, doc, lost = free_names(docs, "_rid", "_doc", "_gone")
    gone = hits.groupBy(F.col("doc").alias(doc)).agg(F.collect_set(F.concat_ws(":", "hi", "lo")).alias(lost))
    keyed = docs.withColumn(rid, F.coalesce(F.col(id_col).cast("bigint"), F.lit(_SMALLEST)))
    joined = keyed.join(gone, F.col(rid) == F.col(doc), "left").drop(rid, doc)

    def rewrite(batches):
        for batch in batches:
            texts = [t or b"" for t in batch.column(batch.schema.get_field_index(text_col)).cast(pa.binary()).to_pylist()]
            drops = []
            for t, keys in zip(texts, batch.column(batch.schema.get_field_index(lost)).to_pylist()):
                keys = set(keys or ())
                drops.append([bool(d) and bool(keys) and ":".join(map(str, _signed(d).tolist())) in keys for d in _digests(t, min_chars)])
            yield finish(batch, texts, drops)

    return joined.mapInArrow(rewrite, schema)


def query(spark, sf_dir: str) -> DataFrame:
    out = dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


ORACLE = r"""
WITH split AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
line AS (SELECT doc_id, ls[i] AS l, i, translate(regexp_replace(regexp_replace(ls[i], '^[\x20\x09-\x0D]+', ''), '[\x20\x09-\x0D]+$', ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM (SELECT doc_id, ls, unnest(range(1, len(ls) + 1)) AS i FROM split)),
rep AS (SELECT k, max(doc_id) AS last FROM line WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
mark AS (SELECT doc_id, i, l, coalesce(last <> doc_id, FALSE) AS gone FROM line LEFT JOIN rep USING (k))
SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (gone)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(l, chr(10) ORDER BY i) FILTER (NOT gone), '')) AS kept_sha256
FROM mark GROUP BY doc_id
"""
