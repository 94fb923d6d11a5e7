"""SimHash fingerprints and near-duplicate classes found with BK-trees.

The trees are sharded by content instead of broadcast whole: two 64-bit fingerprints that differ in at
most ``radius`` bits agree on one of radius + 1 blocks, so each distinct fingerprint goes to the shards of
its block values, a shard builds a BK-tree of each value's fingerprints and follows only the edges within
the radius.  Nothing that grows with the corpus passes through the driver.  Equal fingerprints are one
tree entry from the start; a block value with more entries than a tree should hold is divided again by
the blocks of its remaining bits.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import bytes_of, cut, lookup, trimmed
from outerskew.llm.components import components
from outerskew.llm.shingles import MIN_JACCARD, shingles, signature, tuned, word_hashes

BITS, RADIUS, WIDTH, SEED = 64, 2, 3, 42
#: Entries that one shard should have on average, and that one block value's tree may have before it is divided.
TREE_SIZE = 8192
_LANES = np.uint64(0x0101010101010101)
_CHUNK = 1 << 16


def fingerprint(text, width: int = WIDTH) -> int:
    """64-bit majority vote of the shingles' XXH64; 0 if there are no words."""
    words = bytes_of(text).lower().split()
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    joined = b" ".join(words)
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(lengths + 1) - 1
    starts = ends - lengths
    stops = ends[min(width, len(words)) - 1 :]
    total = np.zeros(BITS, np.int64)
    hashed = xxhash.xxh64_intdigest
    for at in range(0, n, _CHUNK):
        span = zip(starts[at : min(at + _CHUNK, n)].tolist(), stops[at : min(at + _CHUNK, n)].tolist())
        h = np.array([hashed(joined[a:b], SEED) for a, b in span], np.uint64)
        edges = np.arange(0, len(h), 255)
        for bit in range(8):  # eight byte-wide counters in each 64-bit lane, emptied before they can overflow
            lanes = np.add.reduceat((h >> np.uint64(bit)) & _LANES, edges)
            total[bit::8] += lanes.view(np.uint8).reshape(-1, 8).sum(0, dtype=np.int64)
    return int(sum(1 << b for b in np.flatnonzero(2 * total > n).tolist()))


def fingerprints(docs: DataFrame, *, id_col="doc_id", text_col="text", width: int = WIDTH) -> DataFrame:
    """(doc_id, fp long): the fingerprint's bits as a signed long."""

    @trimmed
    def run(batches):
        for b in batches:
            fp = np.array([fingerprint(t, width) for t in b["text"]], np.uint64).view(np.int64)
            yield pd.DataFrame({"doc_id": b["doc_id"], "fp": fp})

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInPandas(run, "doc_id long, fp long")


class BKTree:
    """BK-tree of uint64 codes, in arrays: a node's children are keyed by their distance to it."""

    def __init__(self, codes: np.ndarray):
        self.codes = codes
        n = len(codes)
        self.child = np.full((n, BITS + 1), -1, np.int32)
        at, todo = np.zeros(n, np.int64), np.arange(1, n)
        while len(todo):  # all codes go down together, a level a round; the first at a free edge becomes its node
            d = np.bitwise_count(codes[at[todo]] ^ codes[todo]).astype(np.int64)
            slot = at[todo] * (BITS + 1) + d
            flat = self.child.reshape(-1)
            free = flat[slot] < 0
            _, first = np.unique(slot[free], return_index=True)
            placed = np.flatnonzero(free)[first]
            flat[slot[placed]] = todo[placed]
            at[todo] = flat[slot]
            todo = np.delete(todo, placed)

    def within(self, queries: np.ndarray, radius: int):
        """Pairs (query index, node index) within the radius, in batches."""
        reach = np.arange(-radius, radius + 1)
        for lo in range(0, len(queries), 1024):
            q = np.arange(lo, min(lo + 1024, len(queries)))
            node = np.zeros(len(q), np.int64)
            while len(q):
                d = np.bitwise_count(queries[q] ^ self.codes[node]).astype(np.int64)
                hit = d <= radius
                if hit.any():
                    yield q[hit], node[hit]
                edge = d[:, None] + reach
                ok = (edge >= 0) & (edge <= BITS)
                kids = np.where(ok, self.child[node[:, None], np.clip(edge, 0, BITS)], -1)
                r, c = np.nonzero(kids >= 0)
                q, node = q[r], kids[r, c].astype(np.int64)


def _blocks(lo: int, hi: int, parts: int) -> list[tuple[int, int]]:
    """(first bit, width) of `parts` blocks of bits lo..hi-1."""
    cuts = [lo + (hi - lo) * k // parts for k in range(parts + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:])]


def _value(first: int, width: int):
    return F.shiftrightunsigned("fp", first).bitwiseAND(F.lit((1 << width) - 1))


def near_links(distinct: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(fp, node) with one row per distinct fp -> edges (a, b) of nodes that link every class within the radius.

    Within a shard, links are reduced to a forest, so a group of g fingerprints gives at most g - 1 edges.  Where links must still be verified,
    a forest is not enough, as one that fails hides others: near_copies() compares all documents of the classes.
    """
    blocks = _blocks(0, BITS, radius + 1)
    keys = F.array(*[F.struct(F.lit(k).alias("block"), _value(*b).alias("value")) for k, b in enumerate(blocks)])
    routed = distinct.select("fp", "node", F.explode(keys).alias("k")).select("fp", "node", "k.block", "k.value")
    crowded = cut(routed.groupBy("block", "value").count().filter(F.col("count") > TREE_SIZE).select("block", "value", F.lit(True).alias("crowded")))
    finer = []
    for k, (first, width) in enumerate(blocks):
        rest = [x for a, b in ((0, first), (first + width, BITS)) if b > a for x in _blocks(a, b, radius + 1)]
        # the rest of the bits lies on one or both sides of the block; radius + 1 groups of them
        groups = [rest[i :: radius + 1] for i in range(radius + 1)]
        finer.append(F.array(*[F.xxhash64(F.lit(i), *[_value(*x) for x in g]) for i, g in enumerate(groups)]))
    sub = F.when(F.col("crowded"), F.element_at(F.array(*finer), F.col("block") + 1)).otherwise(F.array(F.lit(0).cast("long")))
    routed = routed.join(crowded, ["block", "value"], "left").select("fp", "node", "block", "value", F.explode(sub).alias("sub"))
    shards = max(1, -(-distinct.count() * (radius + 1) // TREE_SIZE))
    routed = routed.withColumn("bucket", F.xxhash64("block", "value", "sub")).withColumn("shard", F.pmod("bucket", F.lit(shards)))

    def link(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("bucket")
        nodes, place = np.unique(pdf["node"].to_numpy(), return_inverse=True)
        codes = pdf["fp"].to_numpy().view(np.uint64)
        root = np.arange(len(nodes))

        def top(x):
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        a, b = [], []
        bucket = pdf["bucket"].to_numpy()
        edges = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1], True])
        for lo, hi in zip(edges.tolist(), edges[1:].tolist()):
            if hi - lo < 2:
                continue
            own, at = codes[lo:hi], place[lo:hi]
            for q, n in BKTree(own).within(own, radius):
                keep = q > n
                for x, y in zip(at[q[keep]].tolist(), at[n[keep]].tolist()):
                    rx, ry = top(x), top(y)
                    if rx != ry:
                        root[max(rx, ry)] = min(rx, ry)
                        a.append(nodes[x])
                        b.append(nodes[y])
        return pd.DataFrame({"a": np.array(a, np.int64), "b": np.array(b, np.int64)})

    return routed.select("shard", "bucket", "fp", "node").groupBy("shard").applyInPandas(link, "a long, b long")


def near_duplicates(docs: DataFrame, *, id_col="doc_id", text_col="text", width: int = WIDTH, radius: int = RADIUS) -> DataFrame:
    """(doc_id, fingerprint, component_id, kept) for every row.

    Null and empty texts have fingerprint zero and are linked like any other.  component_id is the smallest
    doc_id of the class; kept marks it.  Repeated rows are all kept as rows of one document.  A null id has
    component_id of its fingerprint's class, or null if the class has no id.  Other columns are not read;
    an empty table gives no rows.
    """
    rows = cut(fingerprints(docs, id_col=id_col, text_col=text_col, width=width))
    classes = cut(rows.groupBy("fp").agg(F.min("doc_id").alias("node"), F.count("*").alias("n")))
    found = components(near_links(classes.filter("node is not null").select("fp", "node"), radius))
    labels = classes.join(found, "node", "left").select("fp", "n", F.coalesce("component", "node").alias("component_id"))
    out = lookup(rows, labels, ["fp"], "n", rows.count())
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept"))


#: MinHashes in a band, and the share of pairs at MIN_JACCARD that should collide in some band.
ROWS, RECALL = 5, 0.99
#: Shingles of a group's documents that a task compares with each other; a larger group is compared in pairs of parts of that size.
PART = 1 << 20


def _sketches(docs: DataFrame, id_col: str, text_col: str, rows: int, bands: int) -> DataFrame:
    """(doc_id, t0, t1, fp, bands) of rows with an id: a 128-bit hash of the words, the SimHash and MinHash bands."""

    @trimmed
    def run(batches):
        for b in batches:
            raw = [bytes_of(t) for t in b["t"]]
            same = [xxhash.xxh3_128_intdigest(b" ".join(x.lower().split())) for x in raw]
            yield pd.DataFrame({
                "doc_id": b["doc_id"], "t0": np.array([x >> 64 for x in same], np.uint64).view(np.int64), "t1": np.array([x & (1 << 64) - 1 for x in same], np.uint64).view(np.int64),
                "fp": np.array([fingerprint(t) for t in b["t"]], np.uint64).view(np.int64), "bands": [signature(shingles(word_hashes(x)), rows, bands) for x in raw]})

    at = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("t")).filter("doc_id is not null")
    return at.mapInPandas(run, "doc_id long, t0 long, t1 long, fp long, bands array<long>")


def _sets(docs: DataFrame, nodes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(node, set): the distinct five-word shingles of the texts of the ids in nodes(node)."""

    @trimmed
    def run(batches):
        for b in batches:
            yield pd.DataFrame({"node": b["node"], "set": [np.unique(shingles(word_hashes(bytes_of(t)))).view(np.int64) for t in b["t"]]})

    texts = docs.select(F.col(id_col).cast("long").alias("node"), F.col(text_col).alias("t")).join(nodes, "node")
    return texts.mapInPandas(run, "node long, set array<long>").distinct()


def _verified(sets: DataFrame, pairs: DataFrame, min_jaccard: float) -> DataFrame:
    """Those of pairs (a, b) whose sets have the similarity, exactly; a b of very many pairs meets them where they are."""
    degree = cut(pairs.groupBy("b").agg(F.count("*").alias("n")))
    left = pairs.join(sets.select(F.col("node").alias("a"), F.col("set").alias("x")), "a")
    right = sets.select(F.col("node").alias("b"), F.col("set").alias("y")).join(degree, "b")
    both = lookup(left, right, ["b"], "n", pairs.count()).withColumn("common", F.size(F.array_intersect("x", "y")))
    total = F.size("x") + F.size("y") - F.col("common")
    return cut(both.filter((total == 0) | (F.col("common") >= min_jaccard * total)).select("a", "b").distinct())


def _ordered(pairs: DataFrame) -> DataFrame:
    return cut(pairs.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct())


def _compared(sets: list[np.ndarray], component: np.ndarray, side: np.ndarray | None, min_jaccard: float) -> list[tuple[int, int]]:
    """Pairs (i, j) of a few sets in different components that have the similarity, as a forest; side: only pairs across it.

    Of two components one is not the largest, so its sets meet all others of a size that the similarity allows.
    """
    order = np.argsort([len(x) for x in sets], kind="stable")
    size = np.array([len(sets[k]) for k in order.tolist()])
    _, at = np.unique(np.concatenate([sets[k] for k in order.tolist()]), return_inverse=True)
    edges = np.r_[0, np.cumsum(size)]
    _, root = np.unique(component[order], return_inverse=True)
    largest, out = np.argmax(np.bincount(root)), []
    marked = np.zeros(at.max() + 1, bool)
    for i in np.flatnonzero(root != largest).tolist():
        # a bound wider than the similarity by rounding; the test below decides
        lo, hi = np.searchsorted(size, size[i] * min_jaccard - 1), np.searchsorted(size, size[i] / min_jaccard + 1, "right")
        own = at[edges[i] : edges[i + 1]]
        marked[own] = True
        common = np.add.reduceat(marked[at[edges[lo] : edges[hi]]], edges[lo:hi] - edges[lo], dtype=np.int64)
        marked[own] = False
        hit = (common >= min_jaccard * (size[i] + size[lo:hi] - common)) & (root[lo:hi] != root[i])
        if side is not None:
            hit &= side[order[lo:hi]] != side[order[i]]
        for j in (lo + np.flatnonzero(hit)).tolist():
            if root[i] != root[j]:
                out.append((int(order[i]), int(order[j])))
                root[root == root[j]] = root[i]
    return out


def _across(members: DataFrame, sets: DataFrame, min_jaccard: float, part: int | None = None) -> DataFrame:
    """Links (a, b) that join what all pairs of a group's documents with the similarity join; members (group, node, component), components being joined already.

    Groups of one component need nothing.  A group goes to one task, or in parts to a task for each two of them.
    """
    part = part or PART
    sized = cut(members.distinct().join(sets.select("node", F.size("set").cast("long").alias("size")).filter("size > 0"), "node"))
    groups = sized.groupBy("group").agg(F.count("*").alias("n"), F.sum("size").alias("total"), F.min("component").alias("c0"), F.max("component").alias("c1"))
    groups = cut(groups.filter("c0 <> c1").select("group", "n", "total", F.ceil(F.col("total") / part).alias("parts")))
    work = groups.agg(F.sum(F.col("total") * F.col("parts"))).head()[0] or 0
    placed = lookup(sized, groups, ["group"], "n", sized.count()).withColumn("p", F.pmod(F.xxhash64("node"), F.col("parts")))
    placed = placed.withColumn("q", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    placed = placed.select("group", "node", "component", "p", F.least("p", "q").alias("lo"), F.greatest("p", "q").alias("hi"))
    shards = max(1, -(-work // part))
    placed = placed.withColumn("shard", F.pmod(F.xxhash64("group", "lo", "hi"), F.lit(shards)))

    def compare(pdf: pd.DataFrame) -> pd.DataFrame:
        pairs = []
        for (_, lo, hi), g in pdf.groupby(["group", "lo", "hi"], sort=False):
            component, node = g["component"].to_numpy(), g["node"].to_numpy()
            if (component != component[0]).any():
                side = None if lo == hi else g["p"].to_numpy()
                pairs += [(node[i], node[j]) for i, j in _compared(g["set"].to_list(), component, side, min_jaccard)]
        return pd.DataFrame({"a": np.array([a for a, _ in pairs], np.int64), "b": np.array([b for _, b in pairs], np.int64)})

    return cut(placed.join(sets.filter(F.size("set") > 0), "node").groupBy("shard").applyInPandas(compare, "a long, b long"))


def near_copies(docs: DataFrame, *, id_col="doc_id", text_col="text", radius: int = 6, rows: int = ROWS, recall: float = RECALL, min_jaccard: float = MIN_JACCARD, part: int | None = None) -> DataFrame:
    """(doc_id, component_id) of every row with an id: classes of documents linked by a Jaccard similarity of min_jaccard on five-word shingles.

    Candidates come from BK-trees of SimHashes within the radius, and, as copies at the least similarity differ in more
    bits than any tree can search, from MinHash bands, tuned to catch `recall` of such pairs.  All pairs of documents with a
    band in common, and of those that the trees link, directly or by others, are candidates, verified by their sets of shingles: first the
    trees' forest and a band with the smallest id that has it, then all pairs of a group that these haven't joined.  Texts with the same
    words are one candidate; texts without words are copies of each other, null among them.  Rows that repeat an id are one document.

    What a lookup() reads is cut first, as it reads either side more than once: else its plan repeats all that makes them, with stages, tasks and plans
    for each adaptive step that the driver keeps.
    """
    sketches = cut(_sketches(docs, id_col, text_col, rows, tuned(rows, recall, min_jaccard)))
    classes = cut(sketches.groupBy("t0", "t1").agg(F.min(F.struct("doc_id", "fp", "bands")).alias("c"), F.count("*").alias("n")).select("t0", "t1", "n", "c.fp", "c.bands", F.col("c.doc_id").alias("node")))
    n_classes = classes.count()
    by_fp = cut(classes.groupBy("fp").agg(F.min("node").alias("first"), F.count("*").alias("n")))
    trees = cut(near_links(by_fp.select("fp", F.col("first").alias("node")), radius))
    near = components(trees).select(F.col("node").alias("first"), F.col("component").alias("tree"))
    by_fp = cut(by_fp.join(near, "first", "left").select("fp", "n", "first", F.coalesce("tree", "first").alias("tree")))
    banded = classes.select("node", F.posexplode("bands").alias("k", "band"))
    heads = cut(banded.groupBy("k", "band").agg(F.min("node").alias("first"), F.count("*").alias("n")).filter("n > 1"))
    met = cut(lookup(banded, heads, ["k", "band"], "n", n_classes * tuned(rows, recall, min_jaccard)))
    same = cut(lookup(classes.select("fp", "node"), by_fp, ["fp"], "n", n_classes))
    pairs = _ordered(trees.unionByName(met.select(F.col("node").alias("a"), F.col("first").alias("b"))).unionByName(same.select(F.col("node").alias("a"), F.col("first").alias("b"))))
    sets = cut(_sets(docs, pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), id_col, text_col))
    # an id with several texts is one document: its classes' nodes are linked through it
    links = cut(_verified(sets, pairs, min_jaccard).unionByName(_shared_ids(sketches, classes)))
    groups = met.select("node", F.xxhash64("k", "band").alias("group")).unionByName(same.select("node", F.xxhash64(F.lit(-1), "tree").alias("group")))
    members = groups.join(components(links), "node", "left").select("group", "node", F.coalesce("component", "node").alias("component"))
    found = components(links.unionByName(_across(members, sets, min_jaccard, part)))
    labels = cut(classes.select("t0", "t1", "node", "n").join(found, "node", "left").select("t0", "t1", "n", F.coalesce("component", "node").alias("component_id")))
    return lookup(sketches.select("doc_id", "t0", "t1"), labels, ["t0", "t1"], "n", sketches.count()).select("doc_id", "component_id")


def _shared_ids(sketches: DataFrame, classes: DataFrame) -> DataFrame:
    """Links between the nodes of classes that share an id; few rows, as ids are mostly unique."""
    repeated = sketches.select("doc_id", "t0", "t1").distinct().groupBy("doc_id").agg(F.count("*").alias("texts"), F.collect_list(F.struct("t0", "t1")).alias("t")).filter("texts > 1")
    at = repeated.select("doc_id", F.explode("t").alias("t")).select("doc_id", "t.t0", "t.t1").join(classes.select("t0", "t1", "node"), ["t0", "t1"])
    return at.select(F.col("doc_id").alias("a"), F.col("node").alias("b")).filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))


def distinct_documents(docs: DataFrame, *, id_col="doc_id", text_col="text", **options) -> DataFrame:
    """docs with one document of each class of near_copies(), the one with the smallest id.

    Of rows that repeat an id one stays; rows without an id stay, as nothing can name them.  An empty table stays empty.
    """
    found = near_copies(docs, id_col=id_col, text_col=text_col, **options)
    found = cut(found.groupBy("doc_id").agg(F.min("component_id").alias("component_id"), F.count("*").alias("n")))
    found = found.withColumn("kept", F.col("doc_id") == F.col("component_id")).filter("not kept or n > 1")
    named = F.col(id_col).cast("long") == F.col("_dup_id")
    once = docs.join(found.select(F.col("doc_id").alias("_dup_id")), named, "left_anti")
    again = docs.join(found.filter("kept").select(F.col("doc_id").alias("_dup_id")), named, "left_semi").dropDuplicates([id_col])
    return once.unionByName(again)
