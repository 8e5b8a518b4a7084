"""Benchmark decontamination: size-partitioned min-wise containment search.

An item of a benchmark is short and a document may be long, so their Jaccard
similarity says little; what counts is the share of the item's shingles that
the document holds.  Items are partitioned by size into classes that double.
In each class an item is kept as a min-wise sketch: its lowest shingle hashes
under one fixed random order, as many as the class's upper size needs for the
pigeonhole rule: an item of at most u shingles contained by a share c misses
at most (1 - c)u of them, so one of any floor((1 - c)u) + 1 is in the document.
No qualifying pair is lost.  Documents probe the sketches with all their
shingles (an equi-join; the sketches are broadcast only below a checked size),
and each candidate is verified by exact containment of word shingles.

An item of fewer words than a shingle is one shingle of all its words, and
documents then also offer their runs of that many words.

Words are maximal runs of letters and digits of the lower-cased text.  Defined
results: texts without words (null, empty) match nothing; repeated rows are judged alike, a pair (document id, item id) is
reported once for each distinct text pair; other columns are not read.  DataFrame code only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulestep.llm.common import asked_only, bound, cut_lineage, doc_key, free_names, table

WIDTH, CONTAINED = 5, 80  # words of a shingle; least share in per cent
#: Sketch rows up to this many bytes (at ROW_BYTES each) are broadcast.
BROADCAST_BYTES, ROW_BYTES = 32 << 20, 32


def words(text: Column) -> Column:
    spaced = F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " ")
    return F.filter(F.split(F.trim(spaced), " "), lambda w: w != "")


def shingle_hashes(text: Column, widths: list[int]) -> Column:
    """array<bigint>: hashes of the word shingles of each width; each word is hashed once."""

    def cut(hashed: Column, width: int) -> Column:
        at = F.sequence(F.lit(0), F.size(hashed) - width)
        return F.when(F.size(hashed) >= width, F.transform(at, lambda i: F.xxhash64(*[F.get(hashed, i + k) for k in range(width)]))).otherwise(F.array().cast("array<bigint>"))

    return bound(F.transform(words(text), lambda w: F.xxhash64(w)), lambda h: F.concat(*[cut(h, w) for w in widths]))


def shingle_texts(text: Column, widths: list[int]) -> Column:
    """array<string>: the distinct word shingles of each width."""

    def cut(ws: Column, width: int) -> Column:
        at = F.sequence(F.lit(1), F.size(ws) - width + 1)
        return F.when(F.size(ws) >= width, F.transform(at, lambda i: F.array_join(F.slice(ws, i, width), " "))).otherwise(F.array().cast("array<string>"))

    return bound(words(text), lambda ws: F.array_distinct(F.concat(*[cut(ws, w) for w in widths])))


def of_item(shingles, text: Column, width: int) -> Column:
    """The shingles of an item: of ``width`` words, or all its words as one."""
    by_size = shingles(text, [width])
    for w in range(width - 1, 0, -1):
        by_size = F.when(F.size(words(text)) == w, shingles(text, [w])).otherwise(by_size)
    return by_size


def widths_of(items: DataFrame, text_col: str, width: int) -> list[int]:
    """The shingle widths that the items need; at most ``width`` numbers."""
    short = items.select(F.size(words(F.col(text_col))).alias("n")).where((F.col("n") > 0) & (F.col("n") < width)).distinct().collect()
    return [width, *sorted(r["n"] for r in short)]


def sketches(items: DataFrame, *, item_id: str, text_col: str, width: int = WIDTH, contained: int = CONTAINED) -> DataFrame:
    """(_item, _ih, _class, _min): the min-wise sketch of each item by size class."""
    sized = items.select(*doc_key(item_id, text_col), F.array_sort(F.array_distinct(of_item(shingle_hashes, F.col(text_col), width))).alias("_sh")).where(F.size("_sh") > 0)
    sized = sized.withColumn("_class", F.floor(F.log2(F.size("_sh").cast("double"))).cast("int"))
    upper = F.call_function("shiftleft", F.lit(2), F.col("_class")) - 1
    kept = F.least(F.size("_sh"), F.floor(upper * (100 - contained) / 100).cast("int") + 1)
    return sized.select(F.col("_id").alias("_item"), F.col("_h").alias("_ih"), "_class", F.explode(F.slice("_sh", F.lit(1), kept)).alias("_min"))


def find_contained(docs: DataFrame, items: DataFrame, *, doc_id: str = "doc_id", item_id: str = "item_id", text_col: str = "text", width: int = WIDTH, contained: int = CONTAINED) -> DataFrame:
    """(doc key _id, _h; _item, _ih; n_shared, n_item) of documents that hold at least ``contained`` per cent of an item."""
    sk = sketches(items, item_id=item_id, text_col=text_col, width=width, contained=contained)
    small = sk.count() * ROW_BYTES <= BROADCAST_BYTES
    widths = widths_of(items, text_col, width)
    keyed = docs.select(*doc_key(doc_id, text_col), F.col(text_col).alias("_t"))
    probes = keyed.select("_id", "_h", F.explode(shingle_hashes(F.col("_t"), widths)).alias("_min"))
    cand = probes.join(F.broadcast(sk) if small else sk, "_min").select("_id", "_h", "_item", "_ih").distinct()
    # one row per document with all its candidate items, so that its text is cut into shingles once
    asked = cut_lineage(cand.groupBy(F.col("_id").alias("_cid"), F.col("_h").alias("_ch")).agg(F.collect_list(F.struct("_item", "_ih")).alias("_asked")))
    size = asked.agg(F.coalesce(F.sum(F.size("_asked")), F.lit(0)).alias("n")).first()["n"]
    same_doc = F.col("_cid").eqNullSafe(F.col("_id")) & (F.col("_ch") == F.col("_h"))
    held = asked_only(keyed, asked, size, same_doc, F.col("_h"), F.col("_ch")).withColumn("_ds", shingle_texts(F.col("_t"), widths)).drop("_t")
    itext = items.select(*doc_key(item_id, text_col), F.col(text_col).alias("_it")).withColumnsRenamed({"_id": "_iid", "_h": "_iih"}).dropDuplicates(["_iid", "_iih"])
    pairs = held.select("_id", "_h", "_ds", F.explode("_asked").alias("_a")).select("_id", "_h", "_ds", "_a.*")
    same_item = F.col("_item").eqNullSafe(F.col("_iid")) & (F.col("_ih") == F.col("_iih"))
    # the items' shingles are as long as their texts, times the width: their own size decides
    text_bytes = itext.agg(F.coalesce(F.sum(F.length("_it")), F.lit(0)).alias("n")).first()["n"] * (width + 1) * 4
    itext = itext.withColumn("_is", of_item(shingle_texts, F.col("_it"), width)).drop("_it")
    both = pairs.join(F.broadcast(itext) if text_bytes <= BROADCAST_BYTES else itext, same_item)
    counted = both.select("_id", "_h", "_item", "_ih", F.size(F.array_intersect("_ds", "_is")).cast("bigint").alias("n_shared"), F.size("_is").cast("bigint").alias("n_item"))
    # equal documents are verified each and reported once: cheaper than moving all texts to find equal ones
    return counted.where(F.col("n_shared") * 100 >= F.col("n_item") * contained).distinct()


def decontaminate(docs: DataFrame, items: DataFrame, *, doc_id: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``docs`` without those that hold an item; all columns stay."""
    kid, kh, hid, hh = free_names(docs, "_kid", "_kh", "_hid", "_hh")
    hit = cut_lineage(find_contained(docs, items, doc_id=doc_id, text_col=text_col, **options).select(F.col("_id").alias(hid), F.col("_h").alias(hh)).distinct())
    hit = F.broadcast(hit) if hit.count() * ROW_BYTES <= BROADCAST_BYTES else hit
    key = doc_key(doc_id, text_col)
    return docs.withColumns({kid: key[0], kh: key[1]}).join(hit, F.col(kid).eqNullSafe(F.col(hid)) & (F.col(kh) == F.col(hh)), "left_anti").drop(kid, kh)


def query(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    items = table(spark, sf_dir, "benchmark").select("item_id", "text")
    return find_contained(docs, items).select(F.col("_id").alias("doc_id"), F.col("_item").alias("item_id"), "n_shared", "n_item").distinct()


ORACLE = r"""
WITH dw AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM documents),
iw AS (SELECT item_id, list_filter(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM benchmark),
ds AS (SELECT DISTINCT doc_id, array_to_string(w[i:i+k-1], ' ') AS s FROM (SELECT doc_id, w, k, unnest(range(1, greatest(len(w) - k + 2, 1)::BIGINT)) AS i FROM dw, (SELECT DISTINCT least(len(w), 5) AS k FROM iw WHERE len(w) > 0))),
si AS (SELECT DISTINCT item_id, array_to_string(w[i:i+k-1], ' ') AS s FROM (SELECT item_id, w, least(len(w), 5) AS k, unnest(range(1, greatest(len(w) - 3, 2)::BIGINT)) AS i FROM iw WHERE len(w) > 0)),
size AS (SELECT item_id, count(*) AS n_item FROM si GROUP BY 1)
SELECT doc_id, item_id, count(*)::BIGINT AS n_shared, any_value(n_item)::BIGINT AS n_item
FROM ds JOIN si USING (s) JOIN size USING (item_id) GROUP BY 1, 2 HAVING count(*) * 100 >= any_value(n_item) * 80
"""
