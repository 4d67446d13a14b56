"""N-gram Jaccard join: exact links between documents whose shingle sets are alike, by prefix filters under several global orders.

Two sets with Jaccard t or more share a token among the first n - ceil(t n) + 1 of each, whatever the
order of tokens. The first order is rarity (a frequency sketch of fixed size over all documents, in
steps of an eighth of an octave, then the hash): rare tokens first, so candidates come from small
buckets. Further orders are random permutations. Two prefixes of p tokens must share as many as the
shorter one has beyond the tokens that its set can miss, which under a random order is a strong test;
every candidate must pass it under each further order before any whole set is fetched, and sets are
compared only for pairs that pass all filters. A sketch only orders tokens, so its errors cost time,
never a link.

Documents with one set are one node. Only buckets of a bounded size are expanded into pairs, and only
pairs whose sizes and whose places of the shared token allow the similarity (of the first token that
two sets share, each has at most so many more to share as follow it). In a larger bucket each node is
first compared with one hub (the node in the most and largest buckets, so the least edited of a group
of near copies), which connects most of a group in linear work. Then nodes of such a bucket that are
still in different components are dealt into blocks of bounded size. Two blocks are first compared by
their prefixes under the further orders, all nodes at once; only pairs of blocks with a pair that
passes fetch their whole sets, whose intersections are one product of incidence matrices, from which a
spanning forest of the links is kept. No pair that could connect two components is left out, so the
components are exact. Pairs of blocks, not buckets, are dealt out, so a hot bucket is work for many tasks.

Every link lies inside a component. All links are then found by comparing the nodes of each component
with each other, once for each pair, in products of blocks of bounded size: as pairs (links), or as the
number of links of each node, which grows with the nodes and not with the pairs (classes).

Defined results: words are runs of anything but blank and tab to carriage return, A-Z lower-cased;
with fewer words than the width the whole sequence is one shingle; null or wordless texts have the
empty set and link with nothing; repeated rows are one node; empty tables give no rows; only doc_id
and text are read. Shingles and sets are told apart by 64-bit hashes, up to whose collisions results
are exact.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, released, ship, small_batches, table, text_mark, text_or_empty
from .graph import components
from .hashing import chunks, mix64, shingle_sets

U = np.uint64
SKETCH_BITS = 22
BLOCK = 1 << 16
ORDER_SEEDS = (0x5851F42D4C957F2D, 0x14057B7EF767814F)
FURTHER = [f"order_{i}" for i in range(len(ORDER_SEEDS))]
#: Buckets of more nodes are compared in blocks of about BLOCK_NODES.
SMALL_BUCKET, BLOCK_NODES = 48, 128
#: Blocks of nodes of one component hold about so many nodes or bytes of sets.
INSIDE_NODES, INSIDE_BYTES = 1024, 1 << 20
#: Up to so many ids of nodes with candidates are broadcast; more are joined by a shuffle.
BROADCAST_IDS = 1_000_000
#: Arrow batches hold about so much; the JVM and the Python worker each have one beside all else.
BATCH = "4m"


def _slot(tokens: np.ndarray) -> np.ndarray:
    return (tokens & U((1 << SKETCH_BITS) - 1)).astype(np.int64)


def _count(width: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total = np.zeros(1 << SKETCH_BITS, dtype=np.uint32)
        for batch in batches:
            for raws in chunks(batch["text"]):
                slots, n = np.unique(_slot(np.concatenate(list(shingle_sets(raws, width)))), return_counts=True)
                total[slots] += n.astype(np.uint32)
        for k in range(0, len(total), BLOCK):
            yield pd.DataFrame({"block": [k // BLOCK], "counts": [zlib.compress(_narrow(total[k : k + BLOCK]), 1)]})

    return run


def _narrow(counts: np.ndarray) -> bytes:
    """Counts in as few bytes as the largest needs; the width is the first byte."""
    size = 1 if counts.max() < 1 << 8 else 2 if counts.max() < 1 << 16 else 8
    return bytes([size]) + counts.astype(f"<u{size}").tobytes()


def _wide(raw: bytes) -> np.ndarray:
    raw = zlib.decompress(raw)
    return np.frombuffer(raw, dtype=f"<u{raw[0]}", offset=1).astype(np.int64)


def _add_up(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for block, raw in zip(batch["block"], batch["counts"]):
            total[block] = total[block] + _wide(raw) if block in total else _wide(raw)
    for block, counts in total.items():
        yield pd.DataFrame({"block": [block], "counts": [np.round(8 * np.log2(1.0 + counts)).astype("<u2").tobytes()]})


def rarity_steps(docs: DataFrame, width: int) -> np.ndarray:
    """Logarithmic document frequency by sketch slot, over all documents: a table of fixed size."""
    parts = docs.select(text_or_empty().alias("text")).mapInPandas(released(_count(width)), "block int, counts binary")
    steps = np.zeros(1 << SKETCH_BITS, dtype=np.uint16)
    for r in parts.repartition("block").mapInPandas(released(_add_up), "block int, counts binary").collect():
        steps[r.block * BLOCK : (r.block + 1) * BLOCK] = np.frombuffer(r.counts, "<u2")
    return steps


def prefix_length(n: int, percent: int) -> int:
    """Tokens of a set of n of which one is shared with any set that is alike enough."""
    return n - -(-percent * n // 100) + 1


def _node(tokens: np.ndarray) -> int:
    return int(np.int64(np.uint64(xxhash.xxh3_64_intdigest(tokens.tobytes()))))


def _signatures(width: int, percent: int, steps):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        step = steps.value
        for batch in batches:
            rows = []
            for raws in chunks(batch["text"]):
                for tokens in shingle_sets(raws, width):
                    n = len(tokens)
                    if not n:
                        rows.append((0, None, None))
                        continue
                    rank = (step[_slot(tokens)].astype(U) << U(48)) | (mix64(tokens) >> U(16))
                    k = prefix_length(n, percent)
                    first = np.argpartition(rank, k - 1)[:k] if k < n else np.arange(n)
                    first = first[np.argsort(rank[first])]
                    rows.append((n, _node(tokens), tokens[first].view(np.int64)))
            # Nullable integers from the start: a float column between would round the nodes.
            node = pd.array([r[1] for r in rows], dtype="Int64")
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64").array, "mark": batch["mark"], "n": [r[0] for r in rows], "node": node, "prefix": [r[2] for r in rows]})

    return run


def further_prefixes(tokens: np.ndarray, percent: int) -> list[np.ndarray]:
    """A set's prefix under each further order."""
    k = prefix_length(len(tokens), percent)
    ranks = [mix64(tokens ^ U(seed)) for seed in ORDER_SEEDS]
    return [tokens[np.argpartition(r, k - 1)[:k]] if k < len(tokens) else tokens for r in ranks]


def least_shared(n_a, n_b, percent: int):
    """Tokens that the prefixes of two sets of these sizes share at least under any order, if the sets are alike."""
    both = -(-percent * (n_a + n_b) // (100 + percent))
    beyond = [n - -(-percent * n // 100) + 1 - (n - both) for n in (n_a, n_b)]
    return np.maximum(1, np.minimum(*beyond))


def _sets(width: int, percent: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for raws in chunks(batch["text"]):
                rows = [(_node(t), len(t), t.tobytes(), *[f.tobytes() for f in further_prefixes(t, percent)]) for t in shingle_sets(raws, width) if len(t)]
                yield pd.DataFrame(rows, columns=["node", "n", "tokens", *FURTHER])

    return run


def alike(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets reach the similarity."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def _may_be_alike(percent: int):
    """Of candidates with the prefixes of both sides under the further orders, those that share enough under each."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            good = np.ones(len(batch), dtype=bool)
            need = least_shared(batch["n_a"].to_numpy("int64"), batch["n_b"].to_numpy("int64"), percent)
            for order in FURTHER:
                sides = zip(batch[f"{order}_a"], batch[f"{order}_b"])
                good &= np.array([len(np.intersect1d(np.frombuffer(x, U), np.frombuffer(y, U), assume_unique=True)) for x, y in sides], dtype=np.int64) >= need
            yield batch.loc[good, ["a", "b"]]

    return run


def _verify(percent: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            good = [alike(np.frombuffer(x, U), np.frombuffer(y, U), percent) for x, y in zip(batch["tokens_a"], batch["tokens_b"])]
            yield batch.loc[np.array(good, dtype=bool), ["a", "b"]]

    return run


def _block_candidates(percent: int):
    """Of pairs of blocks (id_a, id_b, heads_a, heads_b), those with a pair of nodes of different labels that passes the filters of all further orders."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for r in range(batch.num_rows):
                x, y = (batch.column(i)[r].values for i in (2, 3))
                sizes = [v.field("n").to_numpy() for v in (x, y)]
                need = least_shared(sizes[0][:, None], sizes[1][None, :], percent)
                good = x.field("label").to_numpy()[:, None] != y.field("label").to_numpy()[None, :]
                for order in FURTHER:
                    if good.any():
                        good &= _shared(*[[np.sort(np.frombuffer(t.as_buffer(), U)) for t in v.field(order)] for v in (x, y)]) >= need
                keep.append(bool(good.any()))
            yield pa.RecordBatch.from_arrays([batch.column(i).filter(pa.array(keep, pa.bool_())) for i in (0, 1)], names=["id_a", "id_b"])

    return run


def _block_links(percent: int):
    """Of pairs of blocks (heads_a, sets_a, heads_b, sets_b), a spanning forest of the links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                x, y = (_unpacked(batch.column(i)[r], batch.column(i + 1)[r]) for i in (0, 2))
                a, b = forest(x, y, percent)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return run


def _unpacked(heads, sets) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    return heads.values.field("node").to_numpy(), heads.values.field("label").to_numpy(), [np.frombuffer(t.as_buffer(), U) for t in sets.values]


def _shared(sets_x: list[np.ndarray], sets_y: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of sorted sets of one block with those of the other, as a matrix."""
    tokens = np.unique(np.concatenate([*sets_x, *sets_y]))
    both = np.zeros((len(sets_x), len(sets_y)))
    step = max(512, (1 << 21) // max(len(sets_x), len(sets_y)))
    for start in range(0, len(tokens), step):
        window = tokens[start : start + step]
        left = _incidence(sets_x, window)
        both += left @ (left if sets_x is sets_y else _incidence(sets_y, window)).T
    return both


def _alike_pairs(sets_x: list[np.ndarray], sets_y: list[np.ndarray], percent: int) -> np.ndarray:
    """Which sets of one block reach the similarity with which of the other, as a matrix."""
    sizes_x, sizes_y = np.array([len(s) for s in sets_x]), np.array([len(s) for s in sets_y])
    both = _shared(sets_x, sets_y)
    return 100 * both >= percent * (sizes_x[:, None] + sizes_y[None, :] - both)


def _inside_links(percent: int, as_pairs: bool):
    """Of pairs of blocks (heads_a, sets_a, heads_b, sets_b; null: the same block), all links as a and b, or as node and number of links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
            for r in range(batch.num_rows):
                ids_x, _, sets_x = _unpacked(batch.column(0)[r], batch.column(1)[r])
                one = not batch.column(2)[r].is_valid
                ids_y, _, sets_y = (ids_x, None, sets_x) if one else _unpacked(batch.column(2)[r], batch.column(3)[r])
                good = _alike_pairs(sets_x, sets_y, percent)
                i, j = np.nonzero(np.triu(good, 1) if one else good)
                a, b = ids_x[i], ids_y[j]
                made.append((np.minimum(a, b), np.maximum(a, b)) if as_pairs else np.unique(np.concatenate([a, b]), return_counts=True))
            first, second = (np.concatenate(x).astype(np.int64) for x in zip(*made))
            yield pa.RecordBatch.from_arrays([pa.array(first, pa.int64()), pa.array(second, pa.int64())], names=["a", "b"] if as_pairs else ["node", "links"])

    return run


def forest(x: tuple, y: tuple, percent: int) -> tuple[list[int], list[int]]:
    """Links between the nodes of two blocks that join different components: a spanning forest of all."""
    (ids_x, labels_x, sets_x), (ids_y, labels_y, sets_y) = x, y
    good = _alike_pairs(sets_x, sets_y, percent) & (labels_x[:, None] != labels_y[None, :])
    parent: dict[int, int] = {}

    def root(v: int) -> int:
        while parent.setdefault(v, v) != v:
            parent[v] = v = parent[parent[v]]
        return v

    a, b = [], []
    for i, j in zip(*np.nonzero(good)):
        p, q = root(int(labels_x[i])), root(int(labels_y[j]))
        if p != q:
            parent[p] = q
            a.append(int(min(ids_x[i], ids_y[j])))
            b.append(int(max(ids_x[i], ids_y[j])))
    return a, b


def _incidence(sets: list[np.ndarray], window: np.ndarray) -> np.ndarray:
    out = np.zeros((len(sets), len(window)), dtype=np.float32)
    for i, s in enumerate(sets):
        mine = s[np.searchsorted(s, window[0]) : np.searchsorted(s, window[-1], "right")]
        out[i, np.searchsorted(window, mine)] = 1
    return out


def _with_blocks(pairs: DataFrame, blocks: DataFrame, columns: list[str]) -> DataFrame:
    """Columns of both blocks beside each pair of block numbers (id_a, id_b)."""
    for s in "ab":
        pairs = pairs.join(blocks.select(F.col("id").alias(f"id_{s}"), *[F.col(c).alias(f"{c}_{s}") for c in columns]), f"id_{s}")
    return pairs


def _fits(x: str, y: str, percent: int):
    return (F.least(x, y) * 100) >= (F.greatest(x, y) * percent)


class NgramJoin:
    """The join over one table of documents (doc_id, text)."""

    def __init__(self, docs: DataFrame, width: int = 4, percent: int = 85):
        self.spark, self.docs, self.width, self.percent = docs.sparkSession, docs, width, percent
        ship(self.spark)
        rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_mark().alias("mark"), text_or_empty().alias("text"))
        with small_batches(self.spark, size=BATCH):
            steps = self.spark.sparkContext.broadcast(rarity_steps(docs, width))
            self.rows = materialise(rows.mapInPandas(released(_signatures(width, percent, steps)), "doc_id long, mark long, n long, node long, prefix array<long>"), "join-signatures")
        steps.unpersist()

    def shared(self) -> DataFrame:
        """token, node, n, place (in the node's prefix) and m (nodes in the token's bucket), for prefix tokens of two nodes or more."""
        nodes = self.rows.filter("n > 0").groupBy("node").agg(F.first("n").alias("n"), F.first("prefix").alias("prefix"))
        tokens = nodes.select("node", "n", F.posexplode("prefix").alias("place", "token"))
        buckets = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("m")).filter("m > 1")
        return materialise(tokens.join(buckets, "token"), "join-shared")

    def _possible(self):
        """Whether sizes and the places of a shared token allow two nodes a and b to be alike."""
        least = F.ceil(F.lit(self.percent) * (F.col("n_a") + F.col("n_b")) / F.lit(100 + self.percent))
        return _fits("n_a", "n_b", self.percent) & (F.least(F.col("n_a") - F.col("place_a"), F.col("n_b") - F.col("place_b")) >= least)

    def small_pairs(self, shared: DataFrame) -> DataFrame:
        """a and b: pairs of buckets of bounded size that may be alike."""
        small = shared.filter(F.col("m") <= SMALL_BUCKET)
        x, y = (small.select("token", *[F.col(c).alias(f"{c}_{s}") for c in ("node", "n", "place")]) for s in "ab")
        pairs = x.join(y, "token").filter((F.col("node_a") < F.col("node_b")) & self._possible())
        return pairs.select(F.col("node_a").alias("a"), F.col("node_b").alias("b"))

    def hub_pairs(self, shared: DataFrame) -> DataFrame:
        """a and b: nodes of larger buckets with their bucket's hub, where they may be alike."""
        large = shared.filter(F.col("m") > SMALL_BUCKET)
        central = large.groupBy("node").agg(F.sum("m").alias("score"))
        hubs = large.join(central, "node").groupBy("token").agg(F.max(F.struct("score", "node", "n", "place")).alias("hub"))
        hubs = hubs.select("token", F.col("hub.node").alias("node_b"), F.col("hub.n").alias("n_b"), F.col("hub.place").alias("place_b"))
        sides = large.select("token", F.col("node").alias("node_a"), F.col("n").alias("n_a"), F.col("place").alias("place_a"))
        pairs = sides.join(hubs, "token").filter((F.col("node_a") != F.col("node_b")) & _fits("n_a", "n_b", self.percent))
        return pairs.select(F.least("node_a", "node_b").alias("a"), F.greatest("node_a", "node_b").alias("b"))

    def verified(self, pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """The pairs that are alike: first those whose prefixes under every further order share enough, then of these the whole sets."""
        side = lambda s, *columns: sets.select(F.col("node").alias(s), *[F.col(c).alias(f"{c}_{s}") for c in columns])
        with small_batches(self.spark, size=BATCH):
            heads = pairs.join(side("a", "n", *FURTHER), "a").join(side("b", "n", *FURTHER), "b")
            maybe = materialise(heads.mapInPandas(released(_may_be_alike(self.percent)), "a long, b long"), "join-maybe")
            whole = maybe.join(side("a", "tokens"), "a").join(side("b", "tokens"), "b")
            return materialise(whole.mapInPandas(released(_verify(self.percent)), "a long, b long"), "join-links")

    def of_nodes(self, sets: DataFrame, nodes: DataFrame) -> DataFrame:
        """The rows of sets for some nodes; few nodes are broadcast, so that the sets of all others are not shuffled."""
        nodes = materialise(nodes.select("node").distinct(), "join-nodes")
        return sets.join(F.broadcast(nodes) if nodes.count() <= BROADCAST_IDS else nodes, "node", "left_semi")

    def sets(self, nodes: DataFrame) -> DataFrame:
        """Whole sets of the given nodes, their sizes and their prefixes under the further orders, from one document of each."""
        wanted = materialise(self.rows.join(nodes, "node", "left_semi").groupBy("node").agg(F.min("doc_id").alias("doc_id")).select("doc_id").distinct(), "join-wanted")
        some = F.broadcast(wanted) if wanted.count() <= BROADCAST_IDS else wanted
        rows = self.docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
        # eqNullSafe: a row without doc_id can stand for a node, too
        found = rows.join(some, rows.doc_id.eqNullSafe(some.doc_id), "left_semi").mapInPandas(released(_sets(self.width, self.percent)), "node long, n long, tokens binary, " + ", ".join(f"{o} binary" for o in FURTHER))
        with small_batches(self.spark, size=BATCH):
            return materialise(found.dropDuplicates(["node"]), "join-sets")

    def connecting(self) -> tuple[DataFrame, DataFrame]:
        """a and b: links that connect every pair of alike nodes, directly or by way of others; and the sets of all nodes that may have links."""
        shared = self.shared()
        pairs = materialise(self.small_pairs(shared).unionByName(self.hub_pairs(shared)).distinct(), "join-pairs")
        large = materialise(shared.filter(F.col("m") > SMALL_BUCKET).select("token", "node"), "join-large")
        nodes = pairs.select(F.explode(F.array("a", "b")).alias("node")).unionByName(large.select("node")).distinct()
        sets = self.sets(nodes)
        found = self.verified(pairs, sets)
        if large.isEmpty():
            return found, sets
        tagged = large.join(components(found), "node", "left").withColumn("label", F.coalesce("label", "node"))
        apart = tagged.groupBy("token").agg(F.min("label").alias("l"), F.max("label").alias("h")).filter("l < h").select("token")
        tagged = materialise(tagged.join(apart, "token", "left_semi"), "join-apart")
        return found.unionByName(self.blocks_apart(tagged, sets)), sets

    def blocks_apart(self, tagged: DataFrame, sets: DataFrame) -> DataFrame:
        """Links between components within large buckets; blocks of one component are not compared with each other."""
        large = tagged.select("token", "node", "label")
        inside = large.groupBy("token", "label").agg(F.count(F.lit(1)).alias("k"))
        large = large.join(inside, ["token", "label"]).withColumn("one", F.when(F.col("k") >= SMALL_BUCKET, F.col("label")))
        # Tokens in the same nodes have the same buckets: one of them is enough.
        whole = large.groupBy("token").agg(F.count(F.lit(1)).alias("all"), F.bit_xor(F.xxhash64("node")).alias("mark")).groupBy("all", "mark").agg(F.min("token").alias("token")).select("token")
        parts = large.groupBy("token", "one").agg(F.count(F.lit(1)).alias("of")).join(whole, "token").select(F.col("token").alias("of_token"), F.col("one").alias("of_one"), "of")
        dealt = large.join(parts, F.col("token").eqNullSafe(F.col("of_token")) & F.col("one").eqNullSafe(F.col("of_one"))).select("token", "node", "label", "one", F.pmod(F.xxhash64("node"), F.ceil(F.col("of") / BLOCK_NODES)).alias("block"))
        member = F.struct("node", "label", "n", *FURTHER, "tokens")
        full = dealt.join(self.of_nodes(sets, dealt), "node").groupBy("token", "one", "block").agg(F.collect_list(member).alias("members"))
        heads = F.transform("members", lambda m: F.struct(*[m[c].alias(c) for c in ("node", "label", "n", *FURTHER)]))
        full = full.select("token", "one", "block", F.monotonically_increasing_id().alias("id"), heads.alias("heads"), F.transform("members", lambda m: m["tokens"]).alias("sets"))
        full = materialise(full, "join-blocks")
        x, y = (full.select("token", *[F.col(c).alias(f"{c}_{s}") for c in ("one", "block", "id")]) for s in "ab")
        order = F.struct(F.coalesce("one_a", F.lit(0)), "block_a") <= F.struct(F.coalesce("one_b", F.lit(0)), "block_b")
        both = x.join(y, "token").filter(order & ~F.coalesce(F.col("one_a") == F.col("one_b"), F.lit(False))).select("id_a", "id_b")
        with small_batches(self.spark, 32, BATCH):
            asked = _with_blocks(both, full, ["heads"]).select("id_a", "id_b", "heads_a", "heads_b")
            maybe = materialise(asked.mapInArrow(released(_block_candidates(self.percent)), "id_a long, id_b long"), "join-block-pairs")
            found = _with_blocks(maybe, full, ["heads", "sets"]).select("heads_a", "sets_a", "heads_b", "sets_b")
            return materialise(found.mapInArrow(released(_block_links(self.percent)), "a long, b long"), "join-links")

    def inside(self, labels: DataFrame, sets: DataFrame, as_pairs: bool) -> DataFrame:
        """All links (a, b), each once, or the number of links of each node (node, links), in parts to be added up; labels: node and label of the components."""
        names = "a long, b long" if as_pairs else "node long, links long"
        sizes = labels.join(sets.select("node", "n"), "node").groupBy("label").agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("tokens")).filter("k > 1")
        # Each block meets every other: the fewer blocks, the less is moved. Their bytes bound them, as sets differ much in size.
        blocks = F.ceil(F.greatest(F.col("k") / INSIDE_NODES, F.col("tokens") * 8 / INSIDE_BYTES)).alias("blocks")
        dealt = materialise(labels.join(sizes.select("label", blocks), "label"), "join-dealt")
        members = lambda rows: rows.join(self.of_nodes(sets.select("node", "tokens"), rows), "node")
        heads = F.transform("members", lambda m: F.struct(m["node"].alias("node"), m["label"].alias("label"))).alias("heads")
        blocked = lambda rows, *key: rows.groupBy(*key).agg(F.collect_list(F.struct("node", "label", "tokens")).alias("members")).select("label", heads, F.transform("members", lambda m: m["tokens"]).alias("sets"))
        nothing = (F.lit(None).cast("array<struct<node:long,label:long>>").alias("heads_b"), F.lit(None).cast("array<binary>").alias("sets_b"))
        alone = lambda blocks: blocks.select(F.col("heads").alias("heads_a"), F.col("sets").alias("sets_a"), *nothing)
        whole = alone(blocked(members(dealt.filter("blocks = 1")), "label"))
        cut = members(dealt.filter("blocks > 1")).withColumn("block", F.pmod(F.xxhash64("node"), "blocks"))
        cut = materialise(blocked(cut, "label", "block").withColumn("id", F.monotonically_increasing_id()), "join-inside")
        # Pairs of blocks, not blocks, are dealt out: a large component is work for many tasks.
        x, y = (cut.select("label", F.col("id").alias(f"id_{s}")) for s in "ab")
        pairs = x.join(y, "label").filter("id_a < id_b").select("id_a", "id_b")
        across = _with_blocks(pairs, cut, ["heads", "sets"]).select("heads_a", "sets_a", "heads_b", "sets_b")
        with small_batches(self.spark, 32, BATCH):
            parts = [materialise(p.mapInArrow(released(_inside_links(self.percent, as_pairs)), names), "join-inside-links") for p in (whole, alone(cut), across)]
        return parts[0].unionByName(parts[1]).unionByName(parts[2])

    def links(self) -> DataFrame:
        """a and b: every link between different nodes, once."""
        found, sets = self.connecting()
        return self.inside(materialise(components(found), "join-labels"), sets, True)

    def memberships(self) -> DataFrame:
        """doc_id and node of every row that has a shingle: the documents that a link's nodes stand for."""
        return self.rows.filter("n > 0").select("doc_id", "node")

    def classes(self, counted: bool = True) -> DataFrame:
        """doc_id, n_shingles, component_id and, if counted, the number of links of the row's node to other nodes and of all links of its component, for every row."""
        found, sets = self.connecting()
        labels = materialise(components(found), "join-labels")
        counts = self.inside(labels, sets, False).groupBy("node").agg(F.sum("links").alias("n_links")) if counted else labels.select("node", F.lit(0).cast("long").alias("n_links"))
        nodes = self.rows.filter("n > 0").groupBy("node").agg(F.min("doc_id").alias("first_doc"))
        nodes = nodes.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
        nodes = nodes.join(counts, "node", "left").withColumn("n_links", F.coalesce("n_links", F.lit(0)))
        ids = nodes.groupBy("label").agg(F.min("first_doc").alias("component_id"), (F.sum("n_links") / 2).cast("long").alias("component_links"))
        of_node = materialise(nodes.join(ids, "label").select("node", "component_id", "n_links", "component_links"), "join-components")
        full = self.rows.filter("n > 0").select("doc_id", "n", "node").join(of_node, "node").select("doc_id", F.col("n").alias("n_shingles"), "component_id", "n_links", "component_links")
        none = F.lit(0).cast("long")
        every = full.unionByName(self.rows.filter("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), none.alias("n_links"), none.alias("component_links")))
        return every if counted else every.drop("n_links", "component_links")

    def representatives(self) -> DataFrame:
        """doc_id and mark (text_mark) of one document of each component: that with the smallest doc_id (null last), then mark. Documents without a shingle all stand for themselves."""
        found, _ = self.connecting()
        labels = materialise(components(found), "join-labels")
        first = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "mark")).alias("first")
        nodes = self.rows.filter("n > 0").groupBy("node").agg(first).join(labels, "node", "left")
        chosen = nodes.groupBy(F.coalesce("label", "node").alias("label")).agg(F.min("first").alias("first")).select("first.doc_id", "first.mark")
        return materialise(chosen.unionByName(self.rows.filter("n = 0").select("doc_id", "mark").distinct()), "join-chosen")


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of all documents linked by a Jaccard similarity of 0.85 over four-word shingles, with their numbers of links."""
    return NgramJoin(table(spark, sf_dir, "documents")).classes()
