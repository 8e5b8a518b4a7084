"""Small helpers shared by the operators of this subpackage."""

from __future__ import annotations

import tempfile

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of text that one numpy step works on; bounds the memory of a task.
BLOCK_BYTES = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in ``spark.checkpoint.dir``; a temporary one only where all runs on one machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return tempfile.mkdtemp(prefix="rulestep-checkpoint-")


def cut_lineage(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared checkpoint folder."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def free_names(df: DataFrame, *names: str) -> list[str]:
    """The names, with as many leading underscores as it takes to clash with no column of ``df``."""
    taken, out = {c.lower() for c in df.columns}, []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        out.append(n)
    return out


#: Rows with keys that are sent to all executors: up to so many bytes, at KEY_ROW_BYTES each.
SENT_BYTES, KEY_ROW_BYTES = 16 << 20, 64
#: Blocks (64 bits each) of the filter that stands in front of a join with more keys.
MOST_BLOCKS = 1 << 20


def asked_only(texts: DataFrame, asked: DataFrame, n_asked: int, same: Column, key: Column, asked_key: Column) -> DataFrame:
    """``texts`` joined (``same``) with the few ``asked``, without moving the texts that nobody asks for.

    Up to a checked size the asked rows go to the texts.  Beyond, the blocks of
    a Bloom filter over their keys do, and only texts that pass it are shuffled.
    ``key`` and ``asked_key`` are the 64-bit keys of both sides.
    """
    if n_asked * KEY_ROW_BYTES <= SENT_BYTES:
        return texts.join(F.broadcast(asked), same)
    blocks_ = min(MOST_BLOCKS, max(1, n_asked // 4))
    block = lambda k: F.pmod(F.xxhash64(k, F.lit(17)), F.lit(blocks_).cast("bigint"))
    word = F.lit(0).cast("bigint")

    def marks(k: Column) -> Column:
        out, h = word, F.xxhash64(k, F.lit(19))
        for i in range(4):
            out = out.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.shiftrightunsigned(h, 6 * i).bitwiseAND(F.lit(63)).cast("int")))
        return out

    at, bits, wanted = free_names(texts, "_block", "_bits", "_word")
    held = asked.select(block(asked_key).alias(at), marks(asked_key).alias(wanted)).groupBy(at).agg(F.bit_or(wanted).alias(wanted))
    near = texts.withColumns({at: block(key), bits: marks(key)}).join(F.broadcast(held), at).where(F.col(wanted).bitwiseAND(F.col(bits)) == F.col(bits))
    return near.drop(at, bits, wanted).join(asked, same)


def with_schema(df: DataFrame, fields: list[T.StructField]) -> T.StructType:
    """Schema of ``df`` with ``fields`` appended; they replace columns of the same name."""
    new = {f.name.lower() for f in fields}
    return T.StructType([f for f in df.schema.fields if f.name.lower() not in new] + fields)


def doc_key(id_col: str, text_col: str) -> list[Column]:
    """Key of a document that survives repeated ids, null ids and null texts."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return [F.col(id_col).alias("_id"), F.xxhash64(text, F.lit(41)).alias("_h")]


def bound(value: Column, use) -> Column:
    """``use(value)`` with ``value`` computed once.

    Catalyst inlines a projected column into the lambdas that use it, which
    would compute it again for each array element; a lambda variable is not
    inlined.
    """
    return F.get(F.transform(F.array(value), use), 0)


def ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def column_bytes(batch: pa.RecordBatch, name: str) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 data and int64 offsets of a text column; null counts as empty."""
    arr = batch.column(batch.schema.get_field_index(name))
    if arr.null_count:
        arr = pc.fill_null(arr, "" if pa.types.is_string(arr.type) or pa.types.is_large_string(arr.type) else b"")
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    _, offs, data = arr.buffers()
    kind = np.int64 if wide else np.int32
    o = np.frombuffer(offs, dtype=kind)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64) if len(arr) else np.zeros(1, np.int64)
    d = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return d, o


def packed_text(df: DataFrame, text_col: str, out: str = "_z") -> DataFrame:
    """``df`` with ``out``, the compressed text, instead of ``text_col``: what a join of whole texts moves.

    Texts are long and shuffles compress lightly; compressing them first
    halves what is written.  Null stays null.
    """
    schema = T.StructType([f for f in df.schema.fields if f.name != text_col] + [T.StructField(out, T.BinaryType())])
    target = arrow_schema(schema)

    def run(batches):
        import zstandard

        pack = zstandard.ZstdCompressor(level=3).compress
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                texts = part.column(part.schema.get_field_index(text_col)).cast(pa.binary()).to_pylist()
                yield pass_through(part, target, {out: pa.array([None if t is None else pack(t) for t in texts], pa.binary())})
            give_back()

    return df.mapInArrow(run, schema)


def unpacked(batch: pa.RecordBatch, col: str = "_z", rows: int = 256):
    """Slices of ``batch`` with the texts of a packed column (None for null), a bounded number of rows at a time."""
    import zstandard

    unpack = zstandard.ZstdDecompressor().decompress
    for i in range(0, batch.num_rows, rows):
        part = batch.slice(i, rows)
        yield part, [None if z is None else unpack(z) for z in part.column(part.schema.get_field_index(col)).to_pylist()]
    give_back()


def blocks(offsets: np.ndarray, limit: int = BLOCK_BYTES):
    """Row ranges whose texts hold about ``limit`` bytes; a longer text stands alone."""
    n, i = len(offsets) - 1, 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1
        j = min(n, max(j, i + 1))
        yield i, j
        i = j


def ids_of(batch: pa.RecordBatch, name: str) -> np.ndarray:
    """Integer ids; null becomes the smallest long."""
    arr = batch.column(batch.schema.get_field_index(name)).cast(pa.int64())
    return pc.fill_null(arr, -(2**63)).to_numpy(zero_copy_only=False)


def pass_through(batch: pa.RecordBatch, schema: pa.Schema, new: dict[str, pa.Array]) -> pa.RecordBatch:
    """``batch`` in the order of ``schema``, with the columns of ``new`` set."""
    cols = [new[f.name] if f.name in new else batch.column(batch.schema.get_field_index(f.name)) for f in schema]
    cols = [c.cast(f.type) if c.type != f.type else c for c, f in zip(cols, schema)]
    return pa.RecordBatch.from_arrays(cols, schema=schema)


def arrow_schema(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def give_back() -> None:
    """Returns freed memory to the system: workers stay alive between tasks, and an executor's memory is shared."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # other C libraries return it by themselves
        pass
