"""N-gram Jaccard join: a MinHash LSH forest and exact verification.

Each text is the set of its runs of ``width`` words. A forest of ``trees`` prefix tries
holds the texts under sequences of ``max_depth`` MinHash values; each trie is a table
sorted by sequence, so texts that share a prefix of any length stand side by side. Two
texts of similarity s share a prefix of d values in at least one tree with probability
1 - (1 - s^d)^trees.

The search starts with whole sequences. What it finds is verified, and the similarities of
the links found, each weighted by the reciprocal of the probability to find it, say how
many links there are and what share of them a shorter prefix would find. The prefix is
shortened to the longest that reaches the target recall, and again, until the links found
show that it is reached; one link at the threshold is always assumed to be missing.

Nothing is paired up at that point. Runs of equal prefix become edges to the first text of
the run, and the connected components of these are disjoint clusters of candidates, so
each text is compared in one cluster only. Inside a cluster the exact number of common
shingles of all its texts is counted through an inverted list, in one task for a small
cluster and in blocks of texts against blocks for a large one; a task returns sums per
text and a spanning forest of its links, never the pairs. Similarity is compared as a
fraction of integers. Clusters that a shorter prefix leaves as they were are not compared
again.

Exact copies count as one text with a multiplicity, whatever their number.

Cases: a null text counts as empty; a text of fewer words than ``width`` has one shingle
of all of them; texts without words are linked to their exact copies only; very long
texts are taken whole; repeated rows are copies of each other; an empty table gives no
rows; further columns are dropped by ``link_documents`` and kept by ``drop_near_copies``,
whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import cut, give_back, small_batches, unused
from nearpairs.llm.components import connected
from nearpairs.llm.hashing import mixed, shingles

#: Texts of a block, and bytes of text that a task compares at a time.
BLOCK_TEXTS, BLOCK_BYTES = 512, 1 << 20


#: Similarities of links are counted in so many steps from the threshold to 1.
STEPS = 16


def find_chance(similarity: np.ndarray, trees: int, depth: int) -> np.ndarray:
    """Probability that two texts share a prefix of depth values in at least one tree."""
    return 1 - (1 - similarity**depth) ** trees


def next_depth(found: np.ndarray, threshold: float, trees: int, depth: int, recall: float) -> int:
    """The longest prefix that is expected to find a share of ``recall`` of all links.

    found counts the links that prefixes of ``depth`` values have found, by STEPS of
    similarity; each stands for 1 / its probability to be found. One more link at the
    threshold is taken to exist.
    """
    similarity = np.r_[threshold, threshold + (1 - threshold) * np.arange(STEPS) / STEPS]
    every = np.r_[1.0, found / find_chance(similarity[1:], trees, depth)]
    while depth > 1 and (every * find_chance(similarity, trees, depth)).sum() < recall * every.sum():
        depth -= 1
    return depth


def forest_signatures(texts: list[bytes], width: int, trees: int, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(MinHash values of each text, 16 bits each, tree by tree; whether the text has words)."""
    hashes, owner = shingles(texts, width)
    there, begin = np.unique(owner, return_index=True)
    values = np.zeros((len(texts), trees * depth), ">u2")
    has = np.zeros(len(texts), bool)
    has[there] = True
    if not len(there):
        return values, has
    draw = np.random.default_rng(5_081)
    factor = draw.integers(0, 1 << 63, trees * depth, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
    shift = draw.integers(0, 1 << 63, trees * depth, dtype=np.uint64)
    room = np.empty_like(hashes)
    for k in range(trees * depth):
        np.multiply(hashes, factor[k], out=room)
        np.add(room, shift[k], out=room)
        np.right_shift(room, np.uint64(20), out=room)
        values[there, k] = (mixed(np.minimum.reduceat(room, begin)) >> np.uint64(48)).astype(np.uint16)
    return values, has


def signatures(docs: DataFrame, width: int, trees: int, depth: int) -> DataFrame:
    """docs with columns doc_id, t1, t2, text: adds n_bytes and signature (null without words), drops text."""

    def sign(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, texts, size = 0, [], 0
            body = batch.column(3)
            for row in range(batch.num_rows + 1):
                if size >= 1_000_000 or row == batch.num_rows:
                    values, has = forest_signatures(texts, width, trees, depth)
                    raw = [v.tobytes() if h else None for v, h in zip(values, has.tolist(), strict=True)]
                    part = [batch.column(i).slice(at, len(texts)) for i in range(3)]
                    yield pa.RecordBatch.from_arrays([*part, pa.array([len(t) for t in texts], pa.int64()), pa.array(raw, pa.binary())], names=["doc_id", "t1", "t2", "n_bytes", "signature"])
                    at, texts, size = row, [], 0
                if row < batch.num_rows:
                    texts.append((body[row].as_py() or "").encode())
                    size += len(texts[-1])
        give_back()

    return docs.select("doc_id", "t1", "t2", "text").mapInArrow(sign, "doc_id long, t1 long, t2 long, n_bytes long, signature binary")


def sorted_tries(nodes: DataFrame, trees: int, depth: int) -> DataFrame:
    """Rows (part, tree, prefix, node), a trie per tree: dealt by ranges of (tree, prefix, node) and sorted."""
    each = F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")
    planted = nodes.where("signature is not null").select("node", "signature", each)
    planted = planted.select("tree", F.expr(f"substring(signature, tree * {2 * depth} + 1, {2 * depth})").alias("prefix"), "node")
    dealt = planted.repartitionByRange("tree", "prefix", "node").sortWithinPartitions("tree", "prefix", "node")
    return cut(dealt.select(F.spark_partition_id().alias("part"), "tree", "prefix", "node"))


def prefix_edges(tries: DataFrame, depth: int, whole: int) -> DataFrame:
    """Edges (a, b) from each text to the first of its run of equal prefixes of ``depth`` values.

    A run that goes on in the next partition has a first text in each; what joins them is
    found on the driver, from the first and last row of every partition.
    """

    def scan(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["part", "a", "b", "key", "last"]
        kept: tuple | None = None  # key and first text of the run that is open
        for batch in batches:
            if not batch.num_rows:
                continue
            node, tree = batch.column("node").to_numpy(), batch.column("tree").to_numpy()
            raw = b"".join(batch.column("prefix").to_pylist())
            values = np.frombuffer(raw, np.uint8).reshape(-1, 2 * whole)[:, : 2 * depth]
            part = batch.column("part")[0].as_py()
            key = lambda i: bytes([tree[i]]) + values[i].tobytes()  # noqa: E731, B023
            start = np.r_[True, (tree[1:] != tree[:-1]) | (values[1:] != values[:-1]).any(1)]
            opens, goes_on = kept is None, kept is not None and kept[0] == key(0)
            head = node[np.maximum.accumulate(np.where(start, np.arange(len(node)), 0))]
            if goes_on:
                head[: int(np.flatnonzero(np.r_[start[1:], True])[0]) + 1] = kept[1]
            edge = np.flatnonzero(head != node)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(edge), part, np.int32)), pa.array(node[edge]), pa.array(head[edge]), pa.nulls(len(edge), pa.binary()), pa.nulls(len(edge), pa.bool_())], names=names)
            if opens:
                yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([node[0]]), pa.array([node[0]]), pa.array([key(0)], pa.binary()), pa.array([False])], names=names)
            kept = (key(len(node) - 1), int(head[-1]), part)
        if kept is not None:
            yield pa.RecordBatch.from_arrays([pa.array([kept[2]], pa.int32()), pa.array([kept[1]]), pa.array([kept[1]]), pa.array([kept[0]], pa.binary()), pa.array([True])], names=names)

    found = cut(tries.mapInArrow(scan, "part int, a long, b long, key binary, last boolean"))
    ends = sorted(((r["part"], r["last"], bytes(r["key"]), r["a"]) for r in found.where("key is not null").collect()), key=lambda x: x[:2])  # two rows a partition
    joined = [(y[3], x[3]) for x, y in zip(ends, ends[1:]) if x[1] and not y[1] and x[2] == y[2]]
    edges = found.where("key is null").select("a", "b")
    return edges.unionByName(edges.sparkSession.createDataFrame(joined, "a long, b long"))


def count_links(cluster: np.ndarray, node: np.ndarray, weight: np.ndarray, side: np.ndarray, texts: list[bytes], width: int, threshold: Fraction) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each text: the weight of the texts linked to it, the least node of its linked component,
    and how many texts are linked to it in each step of similarity.

    Only texts of one cluster are compared and, where side is not 0, only texts of
    different sides.
    """
    n = len(node)
    links, label, steps = np.zeros(n, np.int64), np.arange(n), np.zeros((n, STEPS), np.int64)
    least_of = float(threshold)
    two_sided = bool(side.max() > 0) if n else False
    hashes, owner = shingles(texts, width)
    hashes = mixed(hashes ^ mixed(cluster.astype(np.int64).view(np.uint64))[owner])
    order = np.lexsort((owner, hashes))
    hashes, owner = hashes[order], owner[order]
    fresh = np.r_[True, (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])] if len(hashes) else np.zeros(0, bool)
    hashes, owner = hashes[fresh], owner[fresh]
    size = np.bincount(owner, minlength=n)
    head = np.flatnonzero(np.r_[True, hashes[1:] != hashes[:-1]]) if len(hashes) else np.zeros(0, int)
    length = np.diff(np.r_[head, len(hashes)])
    group = np.repeat(np.arange(len(head)), length)
    shared = np.flatnonzero(length[group] > 1)
    by_text = shared[np.argsort(owner[shared], kind="stable")]
    stop = np.cumsum(np.bincount(owner[shared], minlength=n))
    for i in range(n):
        mine = group[by_text[(stop[i - 1] if i else 0) : stop[i]]]
        if not len(mine):
            continue
        many = length[mine]
        others = owner[np.repeat(head[mine] - np.cumsum(many) + many, many) + np.arange(many.sum())]
        found, common = np.unique(others, return_counts=True) if len(others) < n else (np.arange(n), np.bincount(others, minlength=n))
        union = size[i] + size[found] - common
        linked = (common * threshold.denominator >= threshold.numerator * union) & (found != i) & (common > 0)
        if two_sided:
            linked &= side[found] != side[i]
        if len(j := found[linked]):
            links[i] = weight[j].sum()
            similarity = common[linked] / union[linked]
            steps[i] = np.bincount(np.clip(((similarity - least_of) / (1 - least_of) * STEPS).astype(int), 0, STEPS - 1) if least_of < 1 else np.zeros(len(j), int), minlength=STEPS)
            both = np.unique(np.r_[label[j], label[i]])
            if len(both) > 1:
                label[np.isin(label, both)] = both[0]
    least = np.full(n, np.iinfo(np.int64).max)
    np.minimum.at(least, label, node)
    return links, least[label], steps


def compare_clusters(members: DataFrame, keyed: DataFrame, width: int, threshold: Fraction) -> DataFrame:
    """Rows (node, links, hub, steps) of texts compared with the others of their cluster; one row per
    block that a text meets. members: node, n, t1, t2, rep, n_bytes, cluster."""
    sizes = members.groupBy("cluster").agg(F.count("*").alias("texts"), F.sum("n_bytes").alias("bytes"))
    blocks = F.greatest(F.ceil(F.col("texts") / BLOCK_TEXTS), F.ceil(F.col("bytes") / BLOCK_BYTES)).cast("int")
    sizes = cut(sizes.select("cluster", blocks.alias("blocks"), "bytes"))
    total = sizes.where("blocks = 1").agg(F.sum("bytes")).first()[0] or 0
    bins = max(1, -(-total // BLOCK_BYTES))
    placed = members.join(sizes.select("cluster", "blocks"), "cluster").withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    pair = F.expr("transform(sequence(0, blocks - 1), x -> struct(least(x, block) as i, greatest(x, block) as j, if(x = block, 0, if(x < block, 1, 2)) as side))")
    spread = placed.withColumn("_p", F.explode(pair)).select(
        "cluster", "node", "n", F.col("_p.side").alias("side"),
        F.when(F.col("blocks") == 1, F.pmod(F.xxhash64("cluster"), F.lit(bins))).otherwise(F.xxhash64("cluster", "_p.i", "_p.j")).alias("task"),
        F.when(F.col("blocks") == 1, F.lit(0)).otherwise(F.lit(1)).alias("cut_up"),
    )
    wanted = members.select("t1", "t2", "rep", "node")
    there = (keyed["t1"] == wanted["t1"]) & (keyed["t2"] == wanted["t2"]) & keyed["doc_id"].eqNullSafe(wanted["rep"])
    bodies = keyed.join(wanted, there).select("node", "text").dropDuplicates(["node"])

    def verify(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["cluster", "node", "side"], kind="stable")
        node = group["node"].to_numpy(np.int64)
        links, hub, steps = count_links(group["cluster"].to_numpy(np.int64), node, group["n"].to_numpy(np.int64), group["side"].to_numpy(), [t.encode() for t in group["text"]], width, threshold)
        give_back()
        return pd.DataFrame({"node": node, "links": links, "hub": hub, "steps": list(steps)})

    return cut(spread.join(bodies, "node").groupBy("cut_up", "task").applyInPandas(verify, "node long, links long, hub long, steps array<long>"))


def link_documents(docs: DataFrame, threshold: float = 0.8, width: int = 5, trees: int = 16, max_depth: int = 8, recall: float = 0.9999, key: str = "doc_id", text: str = "text", log: list | None = None) -> DataFrame:
    """One row per document: key, class_id (the least key of its class) and n_links.

    n_links counts the other documents whose similarity is at least the threshold. log takes a
    row (prefix length, links found, expected recall) of each round.
    """
    small_batches(docs.sparkSession)
    exact = Fraction(threshold).limit_denominator(1_000_000)
    body = F.coalesce(F.col(text), F.lit(""))
    keyed = docs.select(F.col(key).cast("long").alias("doc_id"), F.xxhash64(body).alias("t1"), F.xxhash64(F.lit(1), body).alias("t2"), body.alias("text"))
    rows = cut(signatures(keyed, width, trees, max_depth))
    nodes = cut(
        rows.groupBy("t1", "t2")
        .agg(F.min("doc_id").alias("rep"), F.count("*").alias("n"), F.first("n_bytes").alias("n_bytes"), F.first("signature").alias("signature"))
        .withColumn("node", F.monotonically_increasing_id())
    )
    tries, depth = sorted_tries(nodes, trees, max_depth), max_depth
    texts = nodes.drop("signature")
    checked = before = None
    while True:
        cluster = connected(prefix_edges(tries, depth, max_depth)).select("node", F.col("root").alias("cluster"))
        members = texts.join(cluster, "node")
        same = ["size", "mark"]  # a cluster by its number of texts and a hash of all of them
        marks = members.groupBy("cluster").agg(F.count("*").alias("size"), F.bit_xor(F.xxhash64("node")).alias("mark"))
        members = cut(members.join(marks, "cluster"))
        if checked is None:
            checked = compare_clusters(members, keyed, width, exact)
        else:
            old = before.select(*same).distinct()
            kept = members.join(old, same, "left_semi").select("node")
            checked = cut(compare_clusters(members.join(old, same, "left_anti"), keyed, width, exact).unionByName(checked.join(kept, "node", "left_semi")))
        before = members
        sums = checked.agg(*[F.coalesce(F.sum(F.col("steps")[i]), F.lit(0)).alias(f"s{i}") for i in range(STEPS)]).first()
        found = np.array(sums, float) / 2
        shorter = next_depth(found, threshold, trees, depth, recall)
        if log is not None:
            log.append((depth, int(found.sum()), shorter))
        if shorter == depth:
            break
        depth = shorter
    classes = connected(checked.select(F.col("node").alias("a"), F.col("hub").alias("b")))
    links = checked.groupBy("node").agg(F.sum("links").alias("links"))
    named = classes.join(nodes.select("node", "rep"), "node").groupBy("root").agg(F.min("rep").alias("class_id"))
    by_node = nodes.select("node", "t1", "t2", "n", "rep").join(links, "node", "left").join(classes, "node", "left").join(named, "root", "left")
    by_text = by_node.select("t1", "t2", F.coalesce("class_id", "rep").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"))
    return rows.select("doc_id", "t1", "t2").join(by_text, ["t1", "t2"]).select(F.col("doc_id").alias(key), "class_id", "n_links")


def drop_near_copies(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """One document of each class, that of the least key, with all columns as they were.

    Rows that repeat key and text are kept once; different texts of one key, or without a
    key, are different documents.
    """
    t1, t2 = unused(docs.columns, "_t1", "_t2")
    found = link_documents(docs, key=key, text=text, **options)
    stay = found.where(F.col(key).eqNullSafe(F.col("class_id"))).select(F.col(key).alias("_key")).distinct()
    kept = docs.join(stay, docs[key].eqNullSafe(stay["_key"]), "left_semi")
    body = F.coalesce(F.col(text), F.lit(""))
    return kept.withColumns({t1: F.xxhash64(body), t2: F.xxhash64(F.lit(1), body)}).dropDuplicates([key, t1, t2]).drop(t1, t2)
