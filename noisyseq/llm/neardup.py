"""Near-duplicate detection by a chosen-path set similarity join.

A document is the set of its word shingles, as 64-bit hashes. Documents with equal sets
are one class at once. In each of several independent trees the classes branch by
minwise tokens: a node's members go to the child of the token with the least
hash, at deeper levels to several children by several hash functions, so a
pair of similar sets stays together on some path. A node with few members is compared
exhaustively: all pairs of short sketches, a byte of each of 64 minwise tokens, then the
pairs that may be similar on full sets. In a larger node every member's sketch is
compared with a few pivots of the node, and likely pairs of pivot and member are
verified. Members close to a pivot are too alike for tokens to part them; they leave
the tree and all others branch again. What may be similar to a member that left lies in
a wider ball around the same pivots, because sketches that differ in d places can't
differ in their agreement with a third one by more than d. Balls, and what is still in a
large node at the last level, are settled exactly: members in the commonest component
so far need no comparison with each other, and all the others are compared with the
members of other components, block by block.

Trees and nodes are tables of ids alone; sketches join them where they are compared,
and full sets are made once, for members whose sketches are close to another's.

A pair at the threshold s is missed by a tree whose first node is small with
probability 1 - s, by all ``trees`` with (1 - s) ** trees; ``trees_for`` picks
their number for a target recall. Branching again loses some of such pairs more, as two
children are chosen and not all. The sketch's threshold lies five standard
deviations below what such a pair gets.

Null and empty texts, and texts without words, have empty sets and are linked with
nothing. A text with fewer words than a shingle is one shingle. Rows that share a
doc_id are one document, which has the links of all its texts. Rows with a null
doc_id belong to the component of an equal set, if one has an id. An empty table gives
no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from noisyseq.llm.common import dropped, fresh, in_pieces, merged, stored, whole_texts
from noisyseq.llm.components import connected_components
from noisyseq.llm.hashing import LOWER, grams, mix, word_hashes

SMALL_NODE, PIVOTS, LEVELS, CHILDREN = 512, 3, 3, 2
#: Documents on one side of a block of comparisons.
BLOCK = 256
#: Bytes of a sketch, and standard deviations that its threshold lies below what a pair at the threshold gets.
SKETCH_BYTES, DEVIATIONS = 64, 5.0
TOKEN_BYTES = 4
MISS = 1e-5
ODD = np.uint64(1)


#: Share of equal bytes with a pivot from which a member leaves the tree.
INNER = 13 / 16


def trees_for(threshold: float, miss: float = MISS) -> int:
    return max(2, math.ceil(math.log(miss) / math.log(1 - threshold)))


def shingle_set(text: str, k: int) -> np.ndarray:
    """Sorted distinct shingle hashes of the lower-cased words."""
    words = word_hashes(text.encode("utf-8", "surrogatepass").translate(LOWER))
    if 0 < len(words) < k:
        return grams(words, len(words)) ^ np.uint64(len(words))
    return np.unique(grams(words, k))


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """100 * |a & b| >= percent * |a | b|, on sorted distinct arrays."""
    n, m = len(a), len(b)
    if 100 * min(n, m) < percent * max(n, m):
        return False
    small, large = (a, b) if n <= m else (b, a)
    spots = np.searchsorted(large, small)
    both = int((large[np.minimum(spots, len(large) - 1)] == small).sum())
    return 100 * both >= percent * (n + m - both)


def path_tokens(trees: int) -> int:
    """Hash functions of the trees: in each one for the root, CHILDREN for each deeper level."""
    return trees * (1 + CHILDREN * (LEVELS - 1))


def hash_seeds(n: int) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))


SIGNED = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("n_shingles", T.LongType()),
        T.StructField("set_a", T.LongType()),
        T.StructField("set_b", T.LongType()),
        T.StructField("tokens", T.BinaryType()),
        T.StructField("sketch", T.BinaryType()),
    ]
)


def signatures(texts: DataFrame, k: int, trees: int) -> DataFrame:
    """n_shingles, a 128-bit hash of the set, the minwise tokens of the trees' hash functions in 4 bytes each, a sketch of more of them in one."""
    paths = path_tokens(trees)
    seeds = hash_seeds(max(paths, SKETCH_BYTES))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 1):
                sizes, a, b, tokens, sketches = [], [], [], [], []
                for text in batch.column(1).to_pylist():
                    own = shingle_set(text, k)
                    sizes.append(len(own))
                    if len(own):
                        a.append(int(np.add.reduce(mix(own)).view(np.int64)))
                        b.append(int(np.bitwise_xor.reduce(mix(own * np.uint64(0xE7037ED1A0B428DB))).view(np.int64)))
                        least = mix(np.array([((own ^ s) * (s | ODD)).min() for s in seeds]))
                        tokens.append(least[:paths].astype("<u4").tobytes())
                        sketches.append((least[:SKETCH_BYTES] >> np.uint64(40)).astype(np.uint8).tobytes())
                    else:
                        a.append(0)
                        b.append(0)
                        tokens.append(None)
                        sketches.append(None)
                columns = [pa.array(x, kind) for x, kind in zip((sizes, a, b, tokens, sketches), (*[pa.int64()] * 3, *[pa.binary()] * 2), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=SIGNED.names)

    return texts.mapInArrow(run, SIGNED)


def root_nodes(classes: DataFrame, trees: int, per_tree: int) -> DataFrame:
    """doc, tree, node of every class in every tree."""
    each = F.posexplode(F.array(*(F.substring("tokens", t * per_tree * TOKEN_BYTES + 1, TOKEN_BYTES) for t in range(trees)))).alias("tree", "token")
    return classes.select("doc", each).select("doc", "tree", F.xxhash64("tree", "token").alias("node"))


def branches(rest: DataFrame, classes: DataFrame, level: int, per_tree: int, children: int) -> DataFrame:
    """Members (doc, tree, node) at the next level: one row for each of their chosen tokens."""
    members = rest.select("doc", "tree", "node").join(classes.select("doc", "tokens"), "doc")
    first = 1 + (level - 1) * children
    at = [F.expr(f"substring(tokens, (tree * {per_tree} + {first + c}) * {TOKEN_BYTES} + 1, {TOKEN_BYTES})") for c in range(children)]
    chosen = F.array(*(F.struct(F.lit(c).alias("c"), token.alias("token")) for c, token in enumerate(at)))
    spread = members.select("doc", "tree", "node", F.explode(chosen).alias("t"))
    return spread.select("doc", "tree", F.xxhash64("node", "t.c", "t.token").alias("node"))


def sketch_threshold(size: int, percent: int) -> int:
    """Equal bytes that sketches of a similar pair have, but for one pair in some millions."""
    s = percent / 100
    return max(1, math.floor(size * s - DEVIATIONS * math.sqrt(size * s * (1 - s))))


def sketch_rows(column: pa.Array) -> np.ndarray:
    """Binary values of one length as rows of bytes."""
    if not len(column):
        return np.zeros((0, 1), np.uint8)
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(len(column), -1)


def find(parent: list[int], i: int) -> int:
    while parent[i] != i:
        parent[i] = parent[parent[i]]
        i = parent[i]
    return i


def spanning_links(docs: list[int], sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Enough links for the same components as all links have: pairs that are connected already are skipped."""
    parent, out = list(range(len(docs))), []
    for j in range(1, len(docs)):
        for i in range(j):
            a, b = find(parent, i), find(parent, j)
            if a != b and similar(sets[i], sets[j], percent):
                parent[max(a, b)] = min(a, b)
                out.append((docs[i], docs[j]))
    return out


LINKS = T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())])


def link_batch(pairs: list[tuple[int, int]]) -> pa.RecordBatch:
    a, b = zip(*pairs, strict=True) if pairs else ((), ())
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=LINKS.names)


def with_sets(wanted: DataFrame, texts: DataFrame, k: int) -> DataFrame:
    """doc, shingles: the full set of each ``wanted`` doc; only wanted texts are shingled, once each."""
    once = texts.join(merged(wanted.select(F.col("doc").alias("doc_id")).distinct()), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in in_pieces(whole, 1, 2 << 20):
                sets = [shingle_set(t, k).tobytes() for t in batch.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], names=["doc", "shingles"])

    schema = T.StructType([T.StructField("doc", T.LongType()), T.StructField("shingles", T.BinaryType())])
    return once.select("doc_id", "text").mapInArrow(run, schema)


def likely_groups(nodes: DataFrame, percent: int) -> DataFrame:
    """``members``: within small nodes (m: array of doc and sketch), groups that chains of similar sketches connect."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(0)
            flat, ends = column.flatten(), column.value_lengths().to_numpy().cumsum().tolist()
            docs, sketches = flat.field(0).to_pylist(), sketch_rows(flat.field(1))
            least, out, start = sketch_threshold(sketches.shape[1], percent), [], 0
            for end in ends:
                own = sketches[start:end]
                parent = list(range(end - start))
                for i in range(end - start - 1):
                    for j in np.flatnonzero((own[i + 1 :] == own[i]).sum(1) >= least).tolist():
                        a, b = find(parent, i), find(parent, i + 1 + j)
                        parent[max(a, b)] = min(a, b)
                groups: dict[int, list[int]] = {}
                for i in range(end - start):
                    groups.setdefault(find(parent, i), []).append(docs[start + i])
                out += [g for g in groups.values() if len(g) > 1]
                start = end
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.list_(pa.int64()))], names=["members"])

    return nodes.select("m").mapInArrow(run, T.StructType([T.StructField("members", T.ArrayType(T.LongType()))]))


def group_links(groups: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links within groups of at most SMALL_NODE members, on full sets."""
    each = groups.select(F.xxhash64("members").alias("node"), F.explode("members").alias("doc"))

    def run(table: pa.Table) -> pa.Table:
        rows = sorted(zip(table.column("doc").to_pylist(), table.column("shingles").to_pylist(), strict=True))
        return pa.Table.from_batches([link_batch(spanning_links([d for d, _ in rows], [np.frombuffer(x, np.uint64) for _, x in rows], percent))])

    return each.join(sets, "doc").groupBy("node").applyInArrow(run, LINKS)


JUDGED = T.StructType(
    [
        T.StructField("doc", T.LongType()),
        T.StructField("tree", T.IntegerType()),
        T.StructField("node", T.LongType()),
        T.StructField("pivot", T.LongType()),
        T.StructField("lead", T.LongType()),
        T.StructField("ball", T.BooleanType()),
        T.StructField("inner", T.BooleanType()),
    ]
)


def near_pivots(large: DataFrame, percent: int) -> DataFrame:
    """Members (doc, tree, node, sketch) of large nodes, each with the pivot that its sketch is closest to.

    ``pivot`` is null if the two can't be similar. ``inner`` members are close enough to
    leave the tree; whatever may be similar to one of them is in the node's ``ball``. The
    node's least pivot names it in all trees as ``lead``.
    """
    own = F.struct("doc", "sketch")
    picked = large.groupBy("node").agg(F.array_distinct(F.array(F.min(own), *(F.min_by(own, F.struct(F.xxhash64("doc", F.lit(p)), "doc")) for p in range(1, PIVOTS)))).alias("pivots"))
    pivots = stored(picked, "pivots")
    rows = large.join(pivots, "node").select("doc", "tree", "node", "sketch", F.sort_array("pivots").alias("pivots")).select("doc", "tree", "node", "sketch", F.col("pivots.doc").alias("pivots"), F.col("pivots.sketch").alias("sketches"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            best, leads, scores = [], [], []
            for sketch, pivots, sketches in zip(*(batch.column(i).to_pylist() for i in (3, 4, 5)), strict=True):
                own = np.frombuffer(sketch, np.uint8)
                # the least pivot of equals, and a pivot is its own
                score, pivot = max((int((own == np.frombuffer(s, np.uint8)).sum()), -p) for p, s in zip(pivots, sketches, strict=True))
                best.append(-pivot)
                leads.append(pivots[0])
                scores.append((score, len(own)))
            near, ball, inner = (np.array(x, bool) for x in zip(*(places(n, score, percent) for score, n in scores), strict=True)) if scores else ([], [], [])
            pivots = pa.array(best, pa.int64(), mask=~np.array(near, bool))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pivots, pa.array(leads, pa.int64()), pa.array(ball, pa.bool_()), pa.array(inner, pa.bool_())], names=JUDGED.names)

    return rows.mapInArrow(run, JUDGED)


def places(size: int, score: int, percent: int) -> tuple[bool, bool, bool]:
    """Whether a member with ``score`` equal bytes may be similar to its pivot, lies in the ball, leaves the tree.

    Sketches of a pair that may be similar differ in ``size - least`` bytes at most, so
    the partner of a member that leaves has at least ``leave - (size - least)`` bytes equal to the pivot's.
    """
    least, leave = sketch_threshold(size, percent), math.ceil(INNER * size)
    return score >= least, score >= leave - (size - least), score >= leave


def pivot_pairs(judged: DataFrame) -> DataFrame:
    """Stars (a, b): each member of a ball with its pivot, and pivots of a node with each other."""
    stars = judged.where("pivot IS NOT NULL AND pivot <> doc").select(F.col("pivot").alias("a"), F.col("doc").alias("b"))
    heads = judged.where("pivot = doc").groupBy("node").agg(F.min("doc").alias("a"), F.collect_set("doc").alias("all"))
    return stars.unionByName(heads.select("a", F.explode("all").alias("b")).where("a <> b"))


def pair_links(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links among listed pairs (a, b): an a's set meets a block of its b's sets at a time."""
    counts = pairs.groupBy("a").agg(F.ceil(F.count("*") / BLOCK).alias("blocks"))
    dealt = pairs.join(counts, "a").withColumn("block", F.pmod(F.xxhash64("b"), F.col("blocks")))
    cell = F.xxhash64("a", "block").alias("cell")
    sides = dealt.select(cell, F.col("b").alias("doc"), F.lit(False).alias("lead")).unionByName(dealt.select(cell, F.col("a").alias("doc"), F.lit(True).alias("lead")).distinct())

    def run(table: pa.Table) -> pa.Table:
        rows = list(zip(*(table.column(c).to_pylist() for c in ("doc", "lead", "shingles")), strict=True))
        leads = [(d, np.frombuffer(s, np.uint64)) for d, lead, s in rows if lead]
        others = [(d, np.frombuffer(s, np.uint64)) for d, lead, s in rows if not lead]
        return pa.Table.from_batches([link_batch([(a, b) for a, x in leads for b, y in others if similar(x, y, percent)])])

    return sides.join(sets, "doc").groupBy("cell").applyInArrow(run, LINKS)


MARKED = T.StructType(
    [
        T.StructField("cell", T.LongType()),
        T.StructField("doc", T.LongType()),
        T.StructField("component", T.LongType()),
        T.StructField("inner", T.BooleanType()),
        T.StructField("outside", T.BooleanType()),
        T.StructField("sketch", T.BinaryType()),
    ]
)


def cells_of(marked: DataFrame) -> DataFrame:
    """MARKED rows: a block of a node's outsiders by a block of its members, for all such blocks of which one holds inner members."""
    into = lambda n, seed: F.pmod(F.xxhash64("doc", F.lit(seed)), F.ceil(F.col(n) / BLOCK))
    dealt = marked.withColumn("block", into("size", 2)).withColumn("row", into("few", 3))
    few = dealt.where("out")
    sides = few.select("node", F.col("inner").alias("left"), "row").distinct().join(dealt.select("node", F.col("inner").alias("right"), "block").distinct(), "node")
    cells = stored(sides.where("left OR right").withColumn("cell", F.xxhash64("node", "left", "row", "right", "block")), "cells")
    outsiders = few.withColumn("left", F.col("inner")).join(cells, ["node", "left", "row"]).withColumn("outside", F.lit(True))
    members = dealt.withColumn("right", F.col("inner")).join(cells, ["node", "right", "block"]).withColumn("outside", F.lit(False))
    return outsiders.select(MARKED.names).unionByName(members.select(MARKED.names))


def close_in_cell(table: pa.Table, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of outsiders and of members of other components whose sketches may be similar."""
    outside, kinds = table.column("outside").to_numpy(), table.column("component").to_numpy()
    sketches = sketch_rows(table.column("sketch").combine_chunks())
    least = sketch_threshold(sketches.shape[1], percent)
    mine, others = np.flatnonzero(outside), np.flatnonzero(~outside)
    left, right = [], []
    for i in mine.tolist():
        close = others[((sketches[others] == sketches[i]).sum(1) >= least) & (kinds[others] != kinds[i])]
        left.append(np.full(len(close), i))
        right.append(close)
    empty = np.zeros(0, int)
    return np.concatenate([empty, *left]), np.concatenate([empty, *right])


def leftover_links(nodes: DataFrame, links: DataFrame, classes: DataFrame, sets: DataFrame, percent: int) -> DataFrame | None:
    """The exact way for balls and for nodes that are large at the last level (node, doc, inner): pairs of which one is inner.

    With components by the links so far, the members of a node that are outside its
    commonest component are compared, in blocks, with its members of other components:
    sketches first, then the full sets of those that have a close sketch in the block.
    """
    parts = connected_components(links)
    labelled = nodes.join(parts.select(F.col("node").alias("doc"), "component"), "doc", "left")
    held = stored(labelled.select("node", "doc", "inner", F.coalesce("component", "doc").alias("component")), "leftover")
    counts = held.groupBy("node", "component").agg(F.count("*").alias("n"))
    top = counts.groupBy("node").agg(F.max(F.struct("n", "component")).alias("top"), F.sum("n").alias("size"), F.count("*").alias("kinds")).where("kinds > 1")
    top = stored(top.select("node", "size", F.col("top.component").alias("common"), (F.col("size") - F.col("top.n")).alias("few")), "commonest")
    if top.isEmpty():
        dropped(held, top)
        return None
    marked = held.join(top, "node").withColumn("out", F.col("component") != F.col("common")).join(classes.select("doc", "sketch"), "doc")

    def keep_close(table: pa.Table) -> pa.Table:
        table = table.select(MARKED.names).combine_chunks()
        return table.take(pa.array(np.unique(np.concatenate(close_in_cell(table, percent)))))

    close = stored(cells_of(marked).groupBy("cell").applyInArrow(keep_close, MARKED), "close")

    def verify(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        docs, kinds = table.column("doc").to_pylist(), table.column("component").to_pylist()
        shingles = [np.frombuffer(x, np.uint64) for x in table.column("shingles").to_pylist()]
        spots = {c: i for i, c in enumerate(dict.fromkeys(kinds))}
        parent, out = list(range(len(spots))), []
        for i, j in zip(*(x.tolist() for x in close_in_cell(table, percent)), strict=True):
            a, b = find(parent, spots[kinds[i]]), find(parent, spots[kinds[j]])
            if a != b and similar(shingles[i], shingles[j], percent):
                parent[max(a, b)] = min(a, b)
                out.append((docs[i], docs[j]))
        return pa.Table.from_batches([link_batch(out)])

    more = stored(close.join(sets, "doc").groupBy("cell").applyInArrow(verify, LINKS), "more")
    dropped(held, top, close)
    return more


def similarity_links(texts: DataFrame, signed: DataFrame, k: int, percent: int, trees: int) -> DataFrame:
    """Links (a, b) between class representatives, enough for all components."""
    per_tree = 1 + CHILDREN * (LEVELS - 1)
    least = signed.where("n_shingles > 0 AND doc_id IS NOT NULL").groupBy("set_a", "set_b").agg(F.min("doc_id").alias("doc"))
    # as tables here and below, so that joins shuffle both sides and can split hot keys
    least = stored(least, "least")
    # equal sets have equal tokens: a class takes those of its least document
    own = signed.select(F.col("doc_id").alias("doc"), "set_a", "set_b", "tokens", "sketch")
    classes = stored(least.join(own, ["doc", "set_a", "set_b"]).select("doc", "tokens", "sketch").distinct(), "classes")
    members, made = root_nodes(classes, trees, per_tree), [least, classes]
    sketches = classes.select("doc", "sketch")
    groups, pairs, balls, rest = [], [], [], None
    for level in range(LEVELS):
        members = stored(members, "members")
        sizes = stored(members.groupBy("node").agg(F.count("*").alias("size")).where("size > 1"), "sizes")
        sized = stored(members.join(sizes, "node"), "sized")
        dropped(members, sizes)
        made.append(sized)
        few = sized.where(f"size <= {SMALL_NODE}").select("node", "doc").join(sketches, "doc")
        nodes = few.groupBy("node").agg(F.sort_array(F.collect_set(F.struct("doc", "sketch"))).alias("m")).where("size(m) > 1").select("m").distinct()
        groups.append(stored(likely_groups(nodes, percent), "groups"))
        large, rest = sized.where(f"size > {SMALL_NODE}").select("doc", "tree", "node"), None
        if large.isEmpty():
            break
        judged = stored(near_pivots(stored(large.join(sketches, "doc"), "large"), percent), "judged")
        made.append(judged)
        pairs.append(pivot_pairs(judged))
        # a pivot names its balls in all trees, so that equal ones are settled once
        balls.append(judged.where("ball").select(F.col("lead").alias("node"), "doc", "inner"))
        rest = judged.where("NOT inner").select("doc", "tree", "node")
        if level + 1 < LEVELS:
            members = branches(rest, classes, level + 1, per_tree, CHILDREN)
    together = stored(reduce(DataFrame.unionByName, groups).distinct(), "together")
    wanted = together.select(F.explode("members").alias("doc"))
    if balls:
        stars = stored(reduce(DataFrame.unionByName, pairs).distinct(), "stars")
        nodes = reduce(DataFrame.unionByName, balls)
        if rest is not None:
            nodes = nodes.unionByName(rest.select("node", "doc", F.lit(True).alias("inner")))
        nodes = stored(nodes.groupBy("node", "doc").agg(F.max("inner").alias("inner")), "balls")
        wanted = wanted.unionByName(nodes.select("doc")).unionByName(stars.select(F.explode(F.array("a", "b")).alias("doc")))
        made += [stars, nodes]
    # the one time that texts move: for every later comparison of full sets
    sets = stored(with_sets(wanted, texts, k), "sets")
    found = group_links(together, sets, percent)
    if balls:
        found = found.unionByName(pair_links(stars, sets, percent))
    links = stored(found, "links")
    if balls:
        more = leftover_links(nodes, links, classes, sets, percent)
        if more is not None:
            links = links.unionByName(more)
    dropped(sets, together, *made, *groups)
    return links


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, trees: int | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id for every row; sets are similar if 100 * intersection >= percent * union."""
    trees = trees or trees_for(percent / 100)
    texts = whole_texts(docs).withColumn("doc_id", F.col("doc_id").cast("long"))
    signed = stored(signatures(texts, k, trees), "signed")
    parts = connected_components(similarity_links(texts, signed, k, percent, trees))
    own = signed.where("n_shingles > 0").groupBy("set_a", "set_b").agg(F.min("doc_id").alias("doc")).where("doc IS NOT NULL")
    classes = stored(own.join(parts.withColumnRenamed("node", "doc"), "doc", "left").select("set_a", "set_b", F.coalesce("component", "doc").alias("component_id")), "answers")
    rows = signed.select("doc_id", "n_shingles", "set_a", "set_b")
    full = rows.where("n_shingles > 0").join(classes, ["set_a", "set_b"], "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
    return full.unionByName(rows.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def one_of_each_group(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with the least doc_id of each group of near duplicates, and every document that is in none."""
    found = fresh(docs, "found_id")
    kept = near_duplicates(docs.select("doc_id", "text"), k, percent).where("doc_id <=> component_id").select(F.col("doc_id").alias(found))
    return docs.join(merged(kept.distinct()), docs["doc_id"].eqNullSafe(F.col(found)), "left_semi").select(*docs.columns)


def op4_chosen_path_join(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs, k=3, percent=85).withColumn("kept", F.col("doc_id") == F.col("component_id"))
