"""Removal of every byte covered by a long string that also starts earlier.

Two texts that share a string of ``WINDOW`` bytes share, at the same place
inside it, its lowest-hashed substring of ``CORE`` bytes.  So each window is
filed under that core, and the windows of one core, which follow each other,
form one context: the core with up to WINDOW - CORE bytes on each side.

1. Each text gives its contexts as hashes (core, context, position).  Rows are
   sorted by core, and streamed: a context that occurred before is removed as
   a whole; a core with one context needs nothing more.  What is left are
   cores that appear in different contexts, that is, the borders of passages.
2. The first occurrences of those contexts are cut out of their texts and put
   through a column-wise construction of the collection's Burrows-Wheeler
   transform: in each round every context inserts one symbol in front of its
   suffix, and both the transform and the array of common prefixes of
   neighbouring suffixes are rewritten in one pass, from one file to the next.
   (The core itself is one symbol, since it is equal by construction.)  Runs
   of suffixes whose common prefix covers a window are classes of equal
   windows; all but the earliest of a class are marked.
3. Marks are gathered per document and cut out of the text.

Cores with more than ``HOT`` different contexts would make one large
collection; their windows are compared by digest in a native aggregation
instead, which gives the same marks.

Defined results: null and empty texts have no bytes; a null id counts as the
smallest; rows of equal id are told apart by a hash of the text, equal rows
are one document and lose the same bytes; columns of the input stay, except
those named like a result column.
"""

from __future__ import annotations

import os
import tempfile

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, blocks, column_bytes, cut_lineage, free_names, give_back, ids_of, packed_text, pass_through, table, unpacked, with_schema
from rulestep.llm.hashing import Powers, mix, prefix_sums, span_hashes

WINDOW, CORE = 100, 40
#: Contexts of one collection; contexts of a core beyond which its windows are compared by digest.
COLLECTION, HOT = 12_000, 60_000
#: Symbols of a collection from which its arrays live in files, as those of any full collection do; what a last, small
#: collection of a task holds stays in memory.
IN_MEMORY = 1 << 18
_MARKED = 1 << 15  # of a packed place: known to have an earlier equal
_AT = np.uint64((1 << 22) - 1)  # low bits that carry a position inside a block


def _slide_min(a: np.ndarray, width: int) -> np.ndarray:
    size, out = 1, a
    while size * 2 <= width:
        out = np.minimum(out[:-size], out[size:])
        size *= 2
    return np.minimum(out[: len(out) - (width - size)], out[width - size :]) if size < width else out


def contexts(data: np.ndarray, offsets: np.ndarray, powers: Powers):
    """(text, core position, start, stop, core hash, context hash) of all contexts; positions within ``data``."""
    base = int(offsets[0])
    x, o = data[base : int(offsets[-1])], offsets - base
    found = []
    reach = int(_AT) - WINDOW
    for at in range(0, max(1, len(x) - WINDOW + 1), reach):  # a text longer than the position bits is done in pieces
        piece = x[at : at + reach + WINDOW - 1]
        if len(piece) < WINDOW:
            continue
        sums = prefix_sums(piece, powers)
        down = powers.upto(len(piece) + 1)[1]
        n = len(piece) - CORE + 1
        h = mix((sums[CORE:] - sums[:-CORE]) * down[:n])
        low = _slide_min((h & ~_AT) | np.arange(n, dtype=np.uint64), WINDOW - CORE + 1)
        # windows that cross into the next text do not count
        inside = np.ones(len(low), np.bool_)
        for e in (o[1:-1][(o[1:-1] > at) & (o[1:-1] < at + len(piece))] - at).tolist():
            inside[max(0, e - WINDOW + 1) : e] = False
        start = np.flatnonzero(inside & np.concatenate(([True], (low[1:] != low[:-1]) | ~inside[:-1])))
        stop = np.flatnonzero(inside & np.concatenate(((low[1:] != low[:-1]) | ~inside[1:], [True]))) + WINDOW
        core = (low[start] & _AT).astype(np.int64)
        found.append((core + at, start + at, stop + at, h[core], span_hashes(sums, start, stop, powers)))
    if not found:
        return (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),) * 2
    core, start, stop, h, c = (np.concatenate(f) for f in zip(*found))
    text = np.searchsorted(o, start, side="right") - 1
    return text, core, start, stop, h, c


def _pack(h16: np.ndarray, pos: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """One long: text hash, position (32 bits), bytes to its left and to its right (8 bits each)."""
    return (h16 << 48) | (pos << 16) | (left << 8) | right


def _span(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    pos = (v >> 16) & 0xFFFFFFFF
    return pos - ((v >> 8) & 255), pos + (v & 255)


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    t = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.coalesce(F.col(id_col).cast("bigint"), F.lit(-(2**63))).alias("_id"), F.shiftright(F.xxhash64(t), 48).alias("_h16"), F.col(text_col).alias("_t"))


def _combined(a: np.ndarray, c: np.ndarray, doc: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, ...]:
    """Rows of one block with repeats settled: a context that comes later than an equal one of the block is
    marked at once (``_MARKED``) and filed under its document, so that a context that is everywhere does not
    fill one group."""
    o = np.lexsort((v, doc, c, a))
    x, y, d, w = a[o], c[o], doc[o], v[o]
    same = (x[1:] == x[:-1]) & (y[1:] == y[:-1])
    # rows keep their order by document, which compresses well
    keep, later = np.ones(len(a), np.bool_), np.zeros(len(a), np.bool_)
    keep[o[1:]] = ~(same & (d[1:] == d[:-1]) & (w[1:] == w[:-1]))
    later[o[1:]] = same
    a = np.where(later, mix(doc.view(np.uint64)).view(np.int64), a)
    c = np.where(later, 0, c)
    v = np.where(later, v | _MARKED, v)
    return a[keep], c[keep], doc[keep], v[keep]


def context_rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(a, c, doc, v): core hash, context hash, document, packed place."""

    def run(batches):
        powers = Powers()
        for batch in batches:
            data, offs = column_bytes(batch, "_t")
            ids, h16 = ids_of(batch, "_id"), ids_of(batch, "_h16")
            for i, j in blocks(offs):
                o = offs[i : j + 1]
                text, core, start, stop, h, c = contexts(data, o, powers)
                if len(core):
                    v = _pack(h16[i + text], core - (o - o[0])[text], core - start, stop - core)
                    rows = _combined(h.view(np.int64), c.view(np.int64), ids[i + text], v)
                    yield pa.RecordBatch.from_arrays([*map(pa.array, rows)], ["a", "c", "doc", "v"])
            give_back()

    return _keyed(docs, id_col, text_col).mapInArrow(run, "a bigint, c bigint, doc bigint, v bigint")


def repeats(rows: DataFrame) -> DataFrame:
    """(kind, a, doc, v): kind 0 marks a context that occurred before, kind 1 the first occurrences of a core's different contexts."""

    def run(batches):
        last = None  # last distinct row, and whether its core is already known to have several contexts
        wait = None  # first occurrence that waits for a second context of its core
        for batch in batches:
            a, c, doc, v = (batch.column(k).to_numpy() for k in range(4))
            known = v & _MARKED != 0
            if known.any():
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(int(known.sum()), np.int32)), pa.array(a[known]), pa.array(doc[known]), pa.array(v[known] & ~_MARKED)], ["kind", "a", "doc", "v"])
                a, c, doc, v = a[~known], c[~known], doc[~known], v[~known]
            if not len(a):
                continue
            if last is None:
                fresh = np.ones(len(a), np.bool_)
                new_a = fresh.copy()
                new_c = fresh.copy()
            else:
                fresh, new_a, new_c = (np.ones(len(a), np.bool_) for _ in range(3))
                new_a[0] = a[0] != last[0]
                new_c[0] = new_a[0] or c[0] != last[1]
                fresh[0] = new_c[0] or doc[0] != last[2] or v[0] != last[3]
            new_a[1:] = a[1:] != a[:-1]
            new_c[1:] = new_a[1:] | (c[1:] != c[:-1])
            fresh[1:] = new_c[1:] | (doc[1:] != doc[:-1]) | (v[1:] != v[:-1])
            mark = np.flatnonzero(fresh & ~new_c)
            first = np.flatnonzero(new_c)
            # a first occurrence counts if another context of its core is before or after it
            fa = a[first]
            before = np.zeros(len(first), np.bool_)
            before[1:] = fa[1:] == fa[:-1]
            if len(first) and last is not None:
                before[0] = fa[0] == last[0]
            after = np.zeros(len(first), np.bool_)
            after[:-1] = fa[1:] == fa[:-1]
            need = first[before | after]
            kinds = [np.zeros(len(mark), np.int32), np.ones(len(need), np.int32)]
            outs = [np.concatenate((x[mark], x[need])) for x in (a, doc, v)]
            if wait is not None and len(first):
                if fa[0] == wait[0]:
                    kinds.append(np.ones(1, np.int32))
                    outs = [np.append(x, w) for x, w in zip(outs, wait)]
                wait = None
            if len(first) and not before[-1]:
                k = first[-1]
                wait = (a[k], doc[k], v[k])
            last = (a[-1], c[-1], doc[-1], v[-1])
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(kinds)), *map(pa.array, outs)], ["kind", "a", "doc", "v"])

    return rows.repartition("a").sortWithinPartitions("a", "c", "doc", "v").mapInArrow(run, "kind int, a bigint, doc bigint, v bigint")


class _Store:
    """Arrays of one collection, two of each name that take turns: in memory, or in files that each round reads and writes in order.

    They are made once, of the size that the last round needs.
    """

    def __init__(self, external: bool, size: int):
        self.dir = tempfile.TemporaryDirectory(prefix="collection-", dir=os.environ.get("TMPDIR")) if external else None
        self.size, self.turn, self.made = size, 0, {}

    def empty(self, name: str, size: int, kind) -> np.ndarray:
        key = f"{name}{self.turn % 2}"
        if key not in self.made:
            self.made[key] = np.empty(self.size, kind) if self.dir is None else np.memmap(os.path.join(self.dir.name, key), kind, "w+", shape=(self.size,))
        return self.made[key][:size]

    def close(self) -> None:
        self.made.clear()
        if self.dir is not None:
            self.dir.cleanup()


def _range_min(a: np.ndarray, start: np.ndarray, stop: np.ndarray, size: int = 256) -> np.ndarray:
    """min of a[start:stop] for each non-empty range."""
    out = np.empty(len(start), a.dtype)
    near = stop - start <= 4 * size
    if near.any():
        out[near] = _reduce(a, start[near], stop[near])
    far = ~near
    if far.any():
        tops = np.minimum.reduceat(a, np.arange(0, len(a), size))
        s, e = start[far], stop[far]
        bs, be = -(-s // size), e // size
        low = _reduce(tops, bs, be)
        edge = bs * size > s
        low[edge] = np.minimum(low[edge], _reduce(a, s[edge], bs[edge] * size))
        edge = be * size < e
        low[edge] = np.minimum(low[edge], _reduce(a, be[edge] * size, e[edge]))
        out[far] = low
    return out


def _reduce(a: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    if not len(start):
        return a[:0].copy()
    order = np.argsort(start, kind="stable")
    pairs = np.empty(2 * len(start), np.int64)
    pairs[::2], pairs[1::2] = start[order], stop[order]
    padded = np.append(a, a[-1:])
    out = np.empty(len(start), a.dtype)
    out[order] = np.minimum.reduceat(padded, pairs)[::2]
    return out


def collection_bwt(symbols: np.ndarray, offsets: np.ndarray, external: bool = False) -> tuple[np.ndarray, np.ndarray, _Store]:
    """Transform and common prefixes of all suffixes of the strings ``symbols[offsets[i]:offsets[i+1]]``.

    Symbols are positive 16-bit numbers; 0 ends a string.  Suffixes are in
    order, the empty ones first; the prefix array holds the common prefix with
    the suffix before, counted up to 65535.
    """
    n, size, end = len(offsets) - 1, np.diff(offsets), offsets[1:]
    store = _Store(external, n + len(symbols))
    b, p = store.empty("b", n, np.uint16), store.empty("p", n, np.uint16)
    b[:] = np.where(size > 0, symbols[np.maximum(end - 1, 0)], 0)
    p[:] = 0
    at = np.arange(n)
    for j in range(1, int(size.max(initial=0)) + 1):
        go = np.flatnonzero(size >= j)
        order = np.argsort(b, kind="stable")
        ended = len(b) - np.count_nonzero(b)
        rank = np.empty(len(b), np.int64)
        rank[order] = np.arange(len(b))
        t, k = rank[at[go]], at[go]
        mine = b[k]
        before, after = order[np.maximum(t - 1, 0)], order[np.minimum(t + 1, len(b) - 1)]
        has = (t > ended) & (b[before] == mine)
        follows = (t + 1 < len(b)) & (b[after] == mine)
        new = n + t - ended
        total = len(b) + len(go)
        old = np.ones(total, np.bool_)
        old[new] = False
        store.turn += 1
        nb, np_ = store.empty("b", total, np.uint16), store.empty("p", total, np.uint16)
        nb[old], np_[old] = b, p
        nb[new] = np.where(size[go] > j, symbols[np.maximum(end[go] - j - 1, 0)], 0)
        own = np.zeros(len(go), np.uint16)
        own[has] = _range_min(p, before[has] + 1, k[has] + 1) + 1
        np_[new] = own
        np_[new[follows] + 1] = _range_min(p, k[follows] + 1, after[follows] + 1) + 1
        at[go] = new
        b, p = nb, np_
    return b, p, store


def window_classes(symbols: np.ndarray, offsets: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(string, offset, class) of every substring of ``length`` symbols; equal substrings have one class."""
    b, p, store = collection_bwt(symbols, offsets, external=len(symbols) > IN_MEMORY)
    try:
        n, size = len(offsets) - 1, np.diff(offsets)
        order = np.argsort(b, kind="stable")
        rank = np.empty(len(b), np.int64)
        rank[order] = np.arange(len(b))
        kind = np.cumsum(p < length)
        at, strings, places, classes = np.arange(n), [], [], []
        for j in range(1, int(size.max(initial=0)) + 1):
            go = np.flatnonzero(size >= j)
            at[go] = rank[at[go]]  # the n empty suffixes stand where the n end signs sort to
            if j >= length:
                strings.append(go)
                places.append(size[go] - j)
                classes.append(kind[at[go]])
        cat = lambda x: np.concatenate(x) if x else np.zeros(0, np.int64)
        return cat(strings), cat(places), cat(classes)
    finally:
        del b, p
        store.close()


def border_marks(a: np.ndarray, doc: np.ndarray, v: np.ndarray, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(document, packed span) to remove, from the windows of first occurrences of contexts."""
    start, stop = _span(v)
    left = (v >> 8) & 255
    # bytes become 1..256, the core of each distinct hash one symbol above
    _, core = np.unique(a, return_inverse=True)
    raw = np.frombuffer(b"".join(pieces), np.uint8).astype(np.int64) + 1
    size = stop - start
    at = np.concatenate(([0], np.cumsum(size)))
    inner = np.arange(len(raw)) - np.repeat(at[:-1] + left, size)
    raw[at[:-1] + left] = 257 + core
    keep = (inner <= 0) | (inner >= CORE)
    offs = np.concatenate(([0], np.cumsum(size - CORE + 1)))
    string, place, kind = window_classes(raw[keep].astype(np.uint16), offs, WINDOW - CORE + 1)
    first = start[string] + place
    order = np.lexsort((first, v[string] >> 48, doc[string], kind))
    late = np.zeros(len(order), np.bool_)
    late[1:] = kind[order][1:] == kind[order][:-1]
    hit = order[late]
    s, f = string[hit], first[hit]
    o = np.lexsort((f, s))
    s, f = s[o], f[o]
    head = np.flatnonzero(np.concatenate(([True], (s[1:] != s[:-1]) | (f[1:] != f[:-1] + 1)))) if len(s) else np.zeros(0, np.int64)
    tail = np.append(head[1:], len(s))[: len(head)] - 1
    return doc[s[head]], _pack(v[s[head]] >> 48, f[head], np.zeros(len(head), np.int64), f[tail] - f[head] + WINDOW)


def marks(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", hot: int = HOT) -> DataFrame:
    """(doc, v): packed spans to remove."""
    found = cut_lineage(repeats(context_rows(docs, id_col, text_col)))
    need = found.where("kind = 1").select("a", "doc", "v")
    asked = need.withColumn("_h16", F.shiftright("v", 48)).groupBy("doc", "_h16").agg(F.collect_list(F.struct("a", "v")).alias("asked"))
    texts = packed_text(_keyed(docs, id_col, text_col).withColumnRenamed("_h16", "_th"), "_t")

    def cut(batches):
        for batch in batches:
            for part, texts in unpacked(batch):
                lists = part.column(part.schema.get_field_index("asked"))
                n = np.diff(lists.offsets.to_numpy())
                flat = lists.flatten()
                a, v = flat.field("a").to_numpy(), flat.field("v").to_numpy()
                start, stop = _span(v)
                row = np.repeat(np.arange(len(n)), n)
                pieces = [texts[r][i:j] for r, i, j in zip(row.tolist(), start.tolist(), stop.tolist())]
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(ids_of(part, "doc")[row]), pa.array(v), pa.array(pieces, pa.binary())], ["a", "doc", "v", "piece"])

    # equal rows give their pieces twice; a window then finds itself, which the ranking leaves unmarked
    joined = asked.join(texts, (F.col("doc") == F.col("_id")) & (F.col("_h16") == F.col("_th")))
    pieces = joined.select("doc", "asked", "_z").mapInArrow(cut, "a bigint, doc bigint, v bigint, piece binary")
    heavy = need.groupBy("a").count().where(F.col("count") > hot).select("a")
    is_hot = heavy.count() > 0
    plain = pieces.join(heavy, "a", "left_anti") if is_hot else pieces

    def build(batches):
        held: list = []

        def flush(rows):
            a, doc, v = (np.concatenate([r[k] for r in rows]) for k in range(3))
            d, s = border_marks(a, doc, v, [x for r in rows for x in r[3]])
            give_back()
            return pa.RecordBatch.from_arrays([pa.array(d), pa.array(s)], ["doc", "v"])

        count = 0
        for batch in batches:
            a, doc, v = (batch.column(k).to_numpy() for k in range(3))
            piece = batch.column(3).to_pylist()
            i = 0
            while i < len(a):
                # a collection ends where a core ends, once it is large enough
                j = len(a)
                if count + j - i >= COLLECTION:
                    k = max(i, i + COLLECTION - count - 1)
                    ends = np.flatnonzero(a[k + 1 :] != a[k:-1]) if k + 1 < len(a) else np.zeros(0, np.int64)
                    last = held[-1][0][-1] if held else None
                    if len(ends):
                        j = k + 1 + int(ends[0])
                    if count >= COLLECTION and i == 0 and last is not None and a[0] != last:
                        yield flush(held)
                        held, count = [], 0
                        continue
                    if len(ends):
                        held.append((a[i:j], doc[i:j], v[i:j], piece[i:j]))
                        yield flush(held)
                        held, count, i = [], 0, j
                        continue
                held.append((a[i:j], doc[i:j], v[i:j], piece[i:j]))
                count += j - i
                i = j
        if held:
            yield flush(held)

    out = found.where("kind = 0").select("doc", "v").union(plain.repartition("a").sortWithinPartitions("a").mapInArrow(build, "doc bigint, v bigint"))
    if is_hot:
        at = F.shiftright("v", 16).bitwiseAND(F.lit(0xFFFFFFFF)) - F.shiftright("v", 8).bitwiseAND(F.lit(255))
        wins = pieces.join(heavy, "a", "left_semi").select("doc", F.shiftright("v", 48).alias("h"), at.alias("at"), F.posexplode(F.transform(F.sequence(F.lit(1), F.length("piece") - (WINDOW - 1)), lambda i: F.md5(F.substring(F.col("piece"), i, F.lit(WINDOW))))).alias("i", "w"))
        wins = wins.select("w", "doc", "h", (F.col("at") + F.col("i")).alias("s"))
        first = wins.groupBy("w").agg(F.min(F.struct("doc", "h", "s")).alias("f"))
        late = wins.join(first, "w").where(F.struct("doc", "h", "s") != F.col("f"))
        out = out.union(late.select("doc", F.shiftleft("h", 48).bitwiseOR(F.shiftleft("s", 16)).bitwiseOR(F.lit(WINDOW)).alias("v")))
    return out


_NEW = [T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept", T.BinaryType()), T.StructField("removed_spans", T.ArrayType(T.LongType()))]


def dedup_substrings(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", hot: int = HOT) -> DataFrame:
    """``docs`` with n_bytes, n_removed, n_spans, kept (remaining bytes) and removed_spans (start, stop, start, ... in bytes)."""
    found = marks(docs, id_col=id_col, text_col=text_col, hot=hot)
    per_doc = found.withColumn("_gh", F.shiftright("v", 48)).groupBy("doc", "_gh").agg(F.collect_list("v").alias("_marks"))
    schema = with_schema(docs, _NEW)
    target = arrow_schema(schema)
    t = F.coalesce(F.col(text_col), F.lit(""))
    kid, kh, doc, gh, cut, packed = free_names(docs, "_kid", "_kh", "_doc", "_gh", "_marks", "_z")
    per_doc = per_doc.select(F.col("doc").alias(doc), F.col("_gh").alias(gh), F.col("_marks").alias(cut))
    keyed = packed_text(docs.withColumns({kid: F.coalesce(F.col(id_col).cast("bigint"), F.lit(-(2**63))), kh: F.shiftright(F.xxhash64(t), 48)}), text_col, packed)
    names = [c if c != text_col else packed for c in docs.columns]
    joined = keyed.join(per_doc, (F.col(kid) == F.col(doc)) & (F.col(kh) == F.col(gh)), "left").select(*names, cut)

    def run(batches):
        for batch in batches:
            for part, texts in unpacked(batch, packed):
                new: dict[str, list] = {n: [] for n in ("n_bytes", "n_removed", "n_spans", "kept", "removed_spans")}
                for raw, m in zip(texts, part.column(part.schema.get_field_index(cut))):
                    raw, spans = raw or b"", []
                    if m.is_valid:
                        s, e = _span(m.values.to_numpy())
                        o = np.argsort(s, kind="stable")
                        s, e = s[o], np.maximum.accumulate(e[o])
                        head = np.flatnonzero(np.concatenate(([True], s[1:] > e[:-1])))
                        s, e = s[head], e[np.append(head[1:], len(e)) - 1]
                        spans = np.stack((s, e), 1).reshape(-1).tolist()
                    cuts = [0, *spans, len(raw)]
                    kept = b"".join(raw[x:y] for x, y in zip(cuts[::2], cuts[1::2])) if spans else raw
                    for n, value in (("n_bytes", len(raw)), ("n_removed", len(raw) - len(kept)), ("n_spans", len(spans) // 2), ("kept", kept), ("removed_spans", spans)):
                        new[n].append(value)
                arrays = {n: pa.array(v, target.field(n).type) for n, v in new.items()}
                if text_col in target.names:
                    arrays[text_col] = pa.array(texts, pa.binary()).cast(pa.string())
                yield pass_through(part, target, arrays)

    return joined.mapInArrow(run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    out = dedup_substrings(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
