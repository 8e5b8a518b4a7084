"""Similarity join of word n-gram sets by prefix trees.

A text becomes the set of 64-bit hashes of its word shingles.  All sets are
ordered by one global order (the hash value).  Work is split so that sets
which can be similar meet, then a prefix tree (trie) per group does the join:
sets are stored along shared prefixes, a traversal carries the overlap so far,
shares it between all sets below a node, and prunes a subtree when the tokens
that remain cannot reach the overlap that the sizes below it require.

Meeting: two sets with Jaccard similarity of at least p per cent differ in at
most d = (|x| + |y|)(100 - p) / (100 + p) tokens, so of m = d + 1 + e parts of
the token space at least e + 1 are equal in both.  Sizes are put in classes
such that similar sets are in the same or in neighbouring classes; each set
emits, for both class pairs it belongs to, one signature per part that holds
a token.  Empty parts are signed only by sets with more than e of them: if all
equal parts of a pair are empty, both sets have more than e.  No frequent token or
passage makes a long list by itself: a list holds sets that agree on a whole
part.  Equal sets are one member from the start (each task emits a set once).

Sketches before sets: lists that share a member are united to blocks.  Inside
a block sets are first compared by parity sketches, where each token flips one
bit: two sketches differ in at most as many bits as the sets differ in tokens,
so a pair that differs in more than d bits is not similar, and only chains of
pairs that pass stay in one block.  Sets travel afterwards, once each.

Connectivity instead of all pairs: a block of at most ``GROUP`` members is one
trie.  A block of at most ``WIDE`` members is dealt to parts; every two parts
meet, one as a trie that the other searches.  Larger blocks are narrowed down:
(1) each set goes to its longest list and is joined there, lists over
``GROUP`` members being dealt to several tries; (2) lists that still hold
several components send one member of each; (3) lists that still do send all
members, in pairs of parts, so that no link is lost.  Pairs inside one
component are not looked at again.  Components are found by one task if their
edges are few, by alternating star contractions if not, never on the driver.

Defined results: texts without words (null, empty, blank) have size 0, are
linked with nothing and are their own component; texts of fewer words than a
shingle are one shingle; a null id counts as the smallest long in the
component; rows of equal id are one node; other columns are not read by
``components`` and stay in ``keep_one``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rulestep.llm.common import arrow_schema, blocks, column_bytes, cut_lineage, free_names, give_back, ids_of, packed_text, pass_through, table, unpacked
from rulestep.llm.hashing import Powers, mix, shingle_sets

#: Members of one trie; longer lists and blocks are dealt to several.
GROUP = 1000
#: Members of a block whose parts all meet; larger ones are narrowed down by lists first.
WIDE = 20_000
#: Bits of a parity sketch, members of a part that is compared by sketches, members of a block whose parts all meet then.
SKETCH_BITS, SKETCH_PART, SKETCH_WIDE = 2048, 2000, 100_000
#: Edges of one partition of a round of star contraction.
EDGES = 200_000
#: Sets whose signatures a task remembers to have emitted.
SEEN = 1 << 20
_LEAF = 24  # tokens held by one node of a trie


def set_id(u: np.ndarray) -> int:
    """Order-free 64-bit digest of a set."""
    if not len(u):
        return 0
    v = np.array([np.add.reduce(mix(u)), np.bitwise_xor.reduce(mix(u ^ np.uint64(0x5851F42D4C957F2D))), len(u)], np.uint64)
    return int(mix(v[:1] + mix(v[1:2] + mix(v[2:])))[0])


def parity_sketch(u: np.ndarray) -> bytes:
    """Bit i tells whether an odd number of tokens falls on i."""
    return np.packbits(np.bincount((u & np.uint64(SKETCH_BITS - 1)).astype(np.int64), minlength=SKETCH_BITS) & 1).tobytes()


class SizeClasses:
    """Starts of the size classes: sets two or more classes apart are never similar."""

    def __init__(self, percent: int):
        self.percent, self.starts, self.known = percent, [1, 2], {}

    def of(self, n: int) -> int:
        s = self.starts
        while s[-1] <= n:
            s.append(max(s[-1] + 1, 100 * (s[-1] - 1) // self.percent + 1))
        return int(np.searchsorted(s, n, side="right")) - 1

    def parts(self, k: int) -> tuple[int, int]:
        """Parts that pairs from classes k and k + 1 use, and how many of them may be empty unsigned."""
        if k not in self.known:
            while len(self.starts) < k + 3:
                self.of(self.starts[-1])
            most = self.starts[k + 1] - 1 + self.starts[k + 2] - 1
            m = most * (100 - self.percent) // (100 + self.percent) + 1
            spare = int(2 * m * np.exp(-self.starts[k] / m)) + 1
            self.known[k] = (m + spare, spare)
        return self.known[k]


def signatures(u: np.ndarray, classes: SizeClasses) -> np.ndarray:
    """64-bit signatures of the parts of the sorted set ``u``, for both class pairs."""
    c = classes.of(len(u))
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix(u), dtype=np.uint64)))
    out = []
    for k in (c, c - 1) if c else (c,):
        m, spare = classes.parts(k)
        bounds = np.array([(p << 64) // m for p in range(1, m)], np.uint64)
        at = np.concatenate(([0], np.searchsorted(u, bounds), [len(u)]))
        size = np.diff(at)
        s = mix(sums[at[1:]] - sums[at[:-1]] + size.astype(np.uint64) * np.uint64(0x632BE59BD9B4E019) + mix(np.arange(m, dtype=np.uint64) + np.uint64((k + 1) << 32)))
        out.append(s if np.count_nonzero(size == 0) > spare else s[size > 0])
    return np.concatenate(out)


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("bigint").alias("_id"), F.col(text_col).alias("_t"))


def _signed(x) -> np.ndarray:
    return np.asarray(x, np.uint64).view(np.int64)


def document_sets(docs: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(doc, n_shingles, sid, sketch) of each row."""

    def run(batches):
        powers = Powers()
        for batch in batches:
            data, offs = column_bytes(batch, "_t")
            n, sid, sketch = [], [], []
            for i, j in blocks(offs):
                for u in shingle_sets(data, offs[i : j + 1], width, powers):
                    n.append(len(u))
                    sid.append(set_id(u))
                    sketch.append(parity_sketch(u))
            yield pa.RecordBatch.from_arrays([pa.array(ids_of(batch, "_id")), pa.array(n, pa.int64()), pa.array(_signed(sid)), pa.array(sketch, pa.binary())], ["doc", "n_shingles", "sid", "sketch"])
            give_back()

    return _texts(docs, id_col, text_col).mapInArrow(run, "doc bigint, n_shingles bigint, sid bigint, sketch binary")


def set_signatures(docs: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """(sig, sid): the signatures of each distinct set, once per task that meets it."""

    def run(batches):
        powers, classes, seen = Powers(), SizeClasses(percent), set()
        for batch in batches:
            data, offs = column_bytes(batch, "_t")
            for i, j in blocks(offs):
                sigs, owner, count = [], [], []
                for u in shingle_sets(data, offs[i : j + 1], width, powers):
                    sid = set_id(u)
                    if len(u) and sid not in seen:
                        if len(seen) >= SEEN:
                            seen.clear()
                        seen.add(sid)
                        s = signatures(u, classes)
                        sigs.append(s)
                        owner.append(sid)
                        count.append(len(s))
                if sigs:
                    yield pa.RecordBatch.from_arrays([pa.array(_signed(np.concatenate(sigs))), pa.array(_signed(np.repeat(np.array(owner, np.uint64), count)))], ["sig", "sid"])
            give_back()

    return _texts(docs, id_col, text_col).mapInArrow(run, "sig bigint, sid bigint")


def shared_lists(sigs: DataFrame) -> DataFrame:
    """(sig, sid), distinct, of the signatures that at least two different sets have."""

    def run(batches):
        # rows come sorted by (sig, sid); the last row of a batch waits for the next
        held = None  # (sig, sid, whether its list is already known to be shared)
        for batch in batches:
            sig, sid = (batch.column(k).to_numpy() for k in (0, 1))
            if not len(sig):
                continue
            shared0 = False
            if held is not None:
                sig, sid, shared0 = np.concatenate(([held[0]], sig)), np.concatenate(([held[1]], sid)), held[2]
            new = np.ones(len(sig), np.bool_)
            new[1:] = (sig[1:] != sig[:-1]) | (sid[1:] != sid[:-1])
            sig, sid = sig[new], sid[new]
            same = sig[1:] == sig[:-1]
            out = np.zeros(len(sig), np.bool_)
            out[1:] |= same
            out[:-1] |= same
            if shared0:
                out[0] = True
            held = (sig[-1], sid[-1], bool(out[-1]))
            yield pa.RecordBatch.from_arrays([pa.array(sig[:-1][out[:-1]]), pa.array(sid[:-1][out[:-1]])], ["sig", "sid"])
        if held is not None and held[2]:
            yield pa.RecordBatch.from_arrays([pa.array([held[0]], pa.int64()), pa.array([held[1]], pa.int64())], ["sig", "sid"])

    return sigs.repartition("sig").sortWithinPartitions("sig", "sid").mapInArrow(run, "sig bigint, sid bigint")


class _Node:
    __slots__ = ("tokens", "children", "leaves", "least", "most")

    def __init__(self, tokens: list[int], size: int):
        self.tokens, self.children, self.leaves, self.least, self.most = tokens, {}, [], size, size


class Trie:
    """Prefix tree of sorted token lists that reports, for a new list, links to other components."""

    def __init__(self, percent: int):
        self.root, self.percent, self.parent = _Node([], 1 << 60), percent, []
        self.root.most = 0

    def find(self, i: int) -> int:
        p = self.parent
        while p[i] != i:
            p[i] = p[p[i]]
            i = p[i]
        return i

    def union(self, i: int, j: int) -> None:
        i, j = self.find(i), self.find(j)
        self.parent[max(i, j)] = min(i, j)

    def need(self, n: int, m: int) -> int:
        """Least overlap of similar sets of sizes n and m."""
        return -(-self.percent * (n + m) // (100 + self.percent))

    def add(self, tokens: list[int], same_as: int | None = None, *, search: bool = True, insert: bool = True) -> list[int]:
        """Searches and inserts a list; returns earlier members it is similar to, at most one for each component it joins."""
        me = len(self.parent)
        self.parent.append(me)
        if same_as is not None:
            self.union(me, same_as)
        links = self._search(tokens, me) if search else []
        if insert:
            self._insert(tokens, me)
        return links

    def _search(self, x: list[int], me: int) -> list[int]:
        from bisect import bisect_right

        have, n, links = set(x), len(x), []
        stack = [(child, 0, 0) for child in self.root.children.values()]
        while stack:
            node, depth, overlap = stack.pop()
            overlap += len(have.intersection(node.tokens))
            depth += len(node.tokens)
            left = n - bisect_right(x, node.tokens[-1])
            if overlap + min(left, node.most - depth) < self.need(n, node.least):
                continue
            for leaf in node.leaves:
                if overlap >= self.need(n, depth) and self.find(leaf) != self.find(me):
                    self.union(leaf, me)
                    links.append(leaf)
            if node.children:
                stack += [(c, depth, overlap) for c in node.children.values()]
        return links

    def _insert(self, x: list[int], me: int) -> None:
        node, i, n = self.root, 0, len(x)
        while True:
            node.least, node.most = min(node.least, n), max(node.most, n)
            if i == n:
                node.leaves.append(me)
                return
            child = node.children.get(x[i])
            if child is None:
                while i < n:
                    child = _Node(x[i : i + _LEAF], n)
                    node.children[x[i]] = child
                    node, i = child, i + len(child.tokens)
                node.leaves.append(me)
                return
            t = child.tokens
            if x[i : i + len(t)] != t:
                k = 0
                while i + k < n and k < len(t) and x[i + k] == t[k]:
                    k += 1
                upper = _Node(t[:k], child.least)
                upper.most = child.most
                child.tokens = t[k:]
                upper.children = {t[k]: child}
                node.children[x[i]] = upper
                child = upper
            i += len(child.tokens)
            node = child


def _join_groups(members: DataFrame, percent: int) -> DataFrame:
    """(a, b): links between components found in each group.

    ``members`` has g and k (the group), comp, the set u, and role: 0 stands
    in the trie, 1 searches it, 2 does both.
    """

    def run(key, group):
        trie, first, a, b = Trie(percent), {}, [], []
        rows = sorted(zip(group.column("role").to_pylist(), range(group.num_rows)))
        comp, sets_ = group.column("comp").to_pylist(), group.column("u")
        for i, (role, r) in enumerate(rows):
            same = first.setdefault(comp[r], i)
            tokens = np.frombuffer(sets_[r].as_py(), np.uint64).tolist()
            for j in trie.add(tokens, same if same != i else None, search=role > 0, insert=role != 1):
                a.append(comp[r])
                b.append(comp[rows[j][1]])
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return members.groupBy("g", "k").applyInArrow(run, "a bigint, b bigint")


def _sketch_links(members: DataFrame, percent: int) -> DataFrame:
    """(a, b): stars over the members of each group that sketches do not keep apart.

    ``members`` has g, k, node, n, sketch and role (0 stands, 1 searches, 2 both).
    """

    def run(key, group):
        role = group.column("role").to_numpy()
        n, node = group.column("n").to_numpy(), group.column("node").to_numpy()
        words = np.frombuffer(b"".join(group.column("sketch").to_pylist()), np.uint64).reshape(len(n), -1)
        label = np.arange(len(n))
        stand = np.flatnonzero(role != 1)
        stand = stand[np.argsort(n[stand], kind="stable")]
        find = np.flatnonzero(role > 0)
        find = find[np.argsort(n[find], kind="stable")]
        size = n[stand]
        for i in range(0, len(find), 64):
            rows = find[i : i + 64]
            lo = np.searchsorted(size, n[rows[0]] * percent // 100)
            hi = np.searchsorted(size, n[rows[-1]] * 100 // percent + 1, side="right")
            near = stand[lo:hi]
            if not len(near):
                continue
            apart = np.bitwise_count(words[rows, None, :] ^ words[None, near, :]).sum(axis=2, dtype=np.int64)
            apart = np.maximum(apart, np.abs(n[rows, None] - n[None, near]))
            ok = apart * (100 + percent) <= (n[rows, None] + n[None, near]) * (100 - percent)
            for r, hit in zip(rows.tolist(), ok):
                roots = np.unique(np.append(label[near[hit]], label[r]))
                if len(roots) > 1:
                    label[np.isin(label, roots)] = roots[0]
        star = np.flatnonzero(label != np.arange(len(n)))
        return pa.table({"a": pa.array(node[star]), "b": pa.array(node[label[star]])})

    return members.groupBy("g", "k").applyInArrow(run, "a bigint, b bigint")


def _paired(members: DataFrame, size: str, part: int | None = None) -> DataFrame:
    """Members (g and the group's size) dealt to parts, and to every pair of parts with their roles."""
    parted = members.withColumn("nb", F.ceil(F.col(size) / (part or max(1, GROUP // 2)))).withColumn("bi", F.pmod(F.xxhash64("node", F.lit(9)), F.col("nb")))
    met = parted.withColumn("bj", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("nb") - 1)))
    role = F.when(F.col("bi") < F.col("bj"), 0).when(F.col("bi") > F.col("bj"), 1).otherwise(2)
    rest = [c for c in ("node", "comp", "u", "n", "sketch") if c in members.columns]
    return met.select("g", (F.least("bi", "bj") * F.col("nb") + F.greatest("bi", "bj")).alias("k"), *rest, role.alias("role"))


def _with_sets(docs: DataFrame, members: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """``members`` (node, sid and more) with the set of each node, from one join of the texts."""
    schema = T.StructType([f for f in members.schema.fields if f.name != "sid"] + [T.StructField("u", T.BinaryType())])
    target = arrow_schema(schema)

    def cut(batches):
        powers = Powers()
        for batch in batches:
            for part, texts in unpacked(batch):
                offs = np.concatenate(([0], np.cumsum([len(t or b"") for t in texts])))
                us = list(shingle_sets(np.frombuffer(b"".join(t or b"" for t in texts), np.uint8), offs, width, powers))
                want = part.column(part.schema.get_field_index("sid")).to_pylist()
                # rows of equal id may hold other texts than the one that stands for the set
                keep = pa.array([int(_signed([set_id(u)])[0]) == w for u, w in zip(us, want)], pa.bool_())
                yield pass_through(part, target, {"u": pa.array([u.tobytes() for u in us], pa.binary())}).filter(keep)

    texts = packed_text(_texts(docs, id_col, text_col).select(F.coalesce("_id", F.lit(-(2**63))).alias("_id"), "_t"), "_t")
    return members.join(texts, F.col("node") == F.col("_id")).drop("_id").mapInArrow(cut, schema)


#: Edges that one task takes to their components; more go through rounds of contraction.
AT_ONCE = 1_000_000


def _closed(edges: DataFrame) -> DataFrame:
    """(node, comp) of at most ``AT_ONCE`` edges, in one task: labels fall to the smallest of each neighbourhood, and along labels."""

    def run(batches):
        parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
        if not parts:
            return
        a, b = (np.concatenate([p[k] for p in parts]) for k in (0, 1))
        nodes, flat = np.unique(np.concatenate((a, b)), return_inverse=True)
        a, b, label = flat[: len(a)], flat[len(a) :], np.arange(len(nodes))
        while True:
            low = np.minimum(label[a], label[b])
            new = label.copy()
            for side in (a, b, label[a], label[b]):
                np.minimum.at(new, side, low)
            while True:
                jump = new[new]
                if (jump == new).all():
                    break
                new = jump
            if (new == label).all():
                break
            label = new
        moved = np.flatnonzero(label != np.arange(len(nodes)))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[moved]), pa.array(nodes[label[moved]])], ["node", "comp"])

    return edges.coalesce(1).mapInArrow(run, "node bigint, comp bigint")


def _beside(edges: DataFrame, low: DataFrame, count: int) -> DataFrame:
    """``edges`` with the ``m`` of their ``a``.  A node may stand in most edges: its edges are dealt to ``parts`` tasks, its m is copied to each."""
    parts = max(1, min(64, count // EDGES))
    dealt = edges.withColumn("_s", F.pmod(F.xxhash64("b"), F.lit(parts)).cast("int"))
    return dealt.join(low.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))), ["a", "_s"]).drop("_s")


def star_components(edges: DataFrame, *, at_once: int = AT_ONCE) -> DataFrame:
    """(node, comp) for the nodes of ``edges`` (a, b): comp is the smallest node of the component.

    Up to ``at_once`` edges are closed by one task.  More go through alternating
    large-star and small-star contractions: each round takes the minimum of
    each neighbourhood by aggregation and joins it back.  Edges are small rows
    and rounds are many: each works on as few partitions as the edges fill, so
    that rounds do not leave thousands of tiny files behind.
    """
    edges = cut_lineage(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    count, mark = edges.count(), None
    if count <= at_once:
        return cut_lineage(_closed(edges))
    parts = max(1, -(-count // EDGES))
    edges = edges.coalesce(parts)
    while True:
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = _beside(both, low, 2 * count).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = _beside(large, low, count).select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        edges = cut_lineage(small.coalesce(parts))
        now = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s"), F.count_distinct("a").alias("d")).first()
        count = now["n"]
        if (now["n"], now["s"]) == mark and now["d"] == now["n"]:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("comp"))
        mark = (now["n"], now["s"])


def _relabel(members: DataFrame, links: DataFrame) -> DataFrame:
    """``members`` with comp replaced by the component that the links between comps give."""
    moved = star_components(links).withColumnsRenamed({"node": "_from", "comp": "_to"})
    return members.join(moved, members["comp"] == moved["_from"], "left").withColumn("comp", F.coalesce("_to", "comp")).drop("_from", "_to")


def _blocks(edges: DataFrame) -> DataFrame:
    """(g, node, size): the components of ``edges`` with all their nodes."""
    comp = star_components(edges)
    comp = comp.union(comp.select(F.col("comp").alias("node"), "comp").distinct()).withColumnRenamed("comp", "g")
    return comp.join(comp.groupBy("g").agg(F.count(F.lit(1)).alias("size")), "g").select("g", "node", "size")


def _open(members: DataFrame) -> DataFrame:
    """Members of the lists that hold several components; of lists with the same members one."""
    stat = members.groupBy("sig").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count(F.lit(1)).alias("cnt"), F.sum(F.xxhash64("node").cast("decimal(38,0)")).alias("s"), F.bit_xor(F.xxhash64("node", F.lit(3))).alias("x")).where("lo <> hi")
    one = stat.groupBy("cnt", "s", "x").agg(F.min("sig").alias("sig")).select("sig", "cnt")
    return members.join(one, "sig")


def _narrowed(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b): links of the members of large blocks, by lists."""
    # (1) each set in its longest list
    sized = members.join(members.groupBy("sig").agg(F.count(F.lit(1)).alias("cnt")), "sig")
    best = sized.groupBy("node").agg(F.max(F.struct("cnt", "sig")).alias("b")).select("node", F.col("b.sig").alias("sig"), F.col("b.cnt").alias("cnt"))
    dealt = best.select(F.col("sig").alias("g"), F.pmod(F.xxhash64("node"), F.ceil(F.col("cnt") / GROUP)).alias("k"), "node", F.col("node").alias("comp"), F.lit(2).alias("role"))
    found = [cut_lineage(_join_groups(dealt.join(sets, "node"), percent))]
    members = cut_lineage(_relabel(members, found[-1]))
    # (2) one member of each component of the lists that hold several
    for _ in range(2):
        heads = _open(members).groupBy("sig", "comp").agg(F.min("node").alias("node"))
        heads = heads.join(heads.groupBy("sig").agg(F.count(F.lit(1)).alias("c")), "sig")
        dealt = heads.select(F.col("sig").alias("g"), F.pmod(F.xxhash64("node"), F.ceil(F.col("c") / GROUP)).alias("k"), "node", "comp", F.lit(2).alias("role"))
        found.append(cut_lineage(_join_groups(dealt.join(sets, "node"), percent)))
        members = cut_lineage(_relabel(members, found[-1]))
    # (3) all members of the lists that still hold several, every part against every part
    dealt = _paired(_open(members).withColumnRenamed("sig", "g"), "cnt")
    found.append(_join_groups(dealt.join(sets, "node"), percent))
    out = found[0]
    for more in found[1:]:
        out = out.union(more)
    return out


def components(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """(doc, n_shingles, sid, component): one row per row of ``docs``; component is the smallest linked id."""
    shapes = cut_lineage(document_sets(docs, id_col, text_col, width))
    nodes = shapes.where("n_shingles > 0").groupBy("sid").agg(F.min("doc").alias("node"))
    lists = shared_lists(set_signatures(docs, id_col, text_col, width, percent))
    members = cut_lineage(lists.join(nodes, "sid").select("sig", "sid", "node", F.col("node").alias("comp")))
    sids = members.select("node", "sid").distinct()
    members = members.select("sig", "node", "comp")

    # blocks of lists, then of what sketches do not keep apart
    low = members.groupBy("sig").agg(F.min("node").alias("b"))
    block = _blocks(members.join(low, "sig").select(F.col("node").alias("a"), "b"))
    drawn = shapes.select(F.col("doc").alias("node"), F.col("sid").alias("_sid"), F.col("n_shingles").alias("n"), "sketch")
    sketched = sids.join(drawn, "node").where(F.col("sid") == F.col("_sid")).select("node", "n", "sketch").dropDuplicates(["node"])
    whole = block.where(F.col("size") <= SKETCH_WIDE).join(sketched, "node")
    near = _sketch_links(_paired(whole, "size", SKETCH_PART), percent)
    if block.where(F.col("size") > SKETCH_WIDE).limit(1).count():
        listed = members.join(block.where(F.col("size") > SKETCH_WIDE).select("node"), "node", "left_semi")
        listed = listed.join(listed.groupBy("sig").agg(F.count(F.lit(1)).alias("size")), "sig").select(F.col("sig").alias("g"), "size", "node")
        near = near.union(_sketch_links(_paired(listed.join(sketched, "node"), "size", SKETCH_PART), percent))
    block = cut_lineage(_blocks(near).join(sids, "node").select("g", "size", "node", "sid", F.col("node").alias("comp")))
    held = _with_sets(docs, block.where(F.col("size") <= WIDE), id_col, text_col, width)
    met = _paired(held.withColumn("size", F.when(F.col("size") <= GROUP, 1).otherwise(F.col("size"))), "size")
    links = _join_groups(met, percent)
    wide = block.where(F.col("size") > WIDE)
    if wide.limit(1).count():
        sets = cut_lineage(_with_sets(docs, wide.select("node", "sid"), id_col, text_col, width))
        links = links.union(_narrowed(cut_lineage(members.join(wide.select("node"), "node", "left_semi")), sets, percent))
    label = star_components(links)
    of_set = nodes.join(label, "node", "left").select(F.col("sid").alias("_sid"), F.coalesce("comp", "node").alias("component"))
    shapes = shapes.drop("sketch")
    out = shapes.join(of_set, (shapes["sid"] == of_set["_sid"]) & (F.col("n_shingles") > 0), "left")
    return out.select("doc", "n_shingles", "sid", F.coalesce("component", "doc").alias("component"))


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each component: the smallest id; documents without words all stay."""
    comp = components(docs, id_col=id_col, text_col=text_col, width=width, percent=percent)
    stay = comp.where("doc = component").select("doc").distinct()
    (k,) = free_names(docs, "_k")
    keyed = docs.withColumn(k, F.coalesce(F.col(id_col).cast("bigint"), F.lit(-(2**63))))
    return keyed.join(stay, keyed[k] == stay["doc"], "left_semi").drop(k)


def query(spark, sf_dir: str) -> DataFrame:
    out = components(table(spark, sf_dir, "documents"), width=3, percent=90)
    return out.select(F.col("doc").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"))


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 3 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i+2], ' ') END AS s FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 1, 2)::BIGINT)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b USING (s) WHERE a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM c JOIN n nx ON x = nx.doc_id JOIN n ny ON y = ny.doc_id WHERE 100 * c >= 90 * (nx.n + ny.n - c)),
r AS (SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT r.x, l.y FROM r JOIN l ON r.y = l.x)
SELECT doc_id, coalesce(any_value(n), 0)::BIGINT AS n_shingles, min(y) AS component_id FROM r JOIN documents ON doc_id = x LEFT JOIN n USING (doc_id) GROUP BY doc_id
"""
