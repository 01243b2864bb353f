"""N-gram Jaccard join by a MinHash LSH forest with exact verification.

1. A document's set of hashed five-word shingles gets TREES labels of LONGEST minimum hashes, a byte each. Documents with
   equal sets (by 128 bits) are one node; copies need no pairs.
2. The labels of a tree in sorted order are its prefix trie: neighbours in the order share their longest common prefix,
   and the nodes below a trie node lie side by side. One range-partitioned sort of all trees finds the groups that share
   a prefix of the least useful length; stretches are cut anywhere, and joined over the cuts.
3. In each group, pairs are matched at the prefix they share, if their labels agree often enough over all trees that
   they may reach the threshold (an estimate far below it; no pair is judged by it). A group hands on a spanning forest
   of its matches, the deepest first, so that links of any prefix length connect what is matched at that length.
4. Prefixes are shortened adaptively, all trees together, from LONGEST on: a pair of similarity s is matched at length d
   with probability 1 - (1 - s**d)**TREES, so the matches found tell how many there must be; it ends when the share found
   reaches the target recall. One pair at the threshold is always assumed, so without matches the prefix is shortened
   until the target holds for each single pair.
5. The components of the links hold all candidate pairs. The nodes of a component come together once, large ones in tiles
   (pairs of blocks of bounded size), and all pairs are verified exactly on the shingle sets. Tiles give counts per node
   and a spanning forest of the verified links, never pairs. Components of the verified links are the classes.

Words are the stretches between blanks; texts of one to four words have one shingle of all their words. Null and empty
texts have none and are classes of their own without links. Null doc_ids are left out, repeated rows are copies;
extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import textkit as K
from .common import checkpointed, table, trimmed
from .graph import components

SHINGLE, SIMILARITY = 5, 0.8
TREES, LONGEST, RECALL = 24, 8, 0.9999
BLOCK = 512
#: Nodes below one trie node that are matched pair by pair; in larger groups each is linked to its neighbours in the order.
GROUP = 512
#: Pairs whose labels agree in a share this far below the threshold are no matches (over six standard deviations).
SLACK = 0.2


def found_at(depth: int, similarity: float, trees: int = TREES) -> float:
    """Probability that a pair shares a prefix of this length in some tree."""
    return 1 - (1 - similarity**depth) ** trees


def depth_for(recall: float = RECALL, trees: int = TREES, similarity: float = SIMILARITY, longest: int = LONGEST) -> int:
    """The longest prefix at which each single pair of the given similarity is found with at least that probability."""
    depth = longest
    while depth > 1 and found_at(depth, similarity, trees) < recall:
        depth -= 1
    return depth


def shortened(matches: list[tuple[int, float, int]], recall: float = RECALL, similarity: float = SIMILARITY) -> tuple[int, float]:
    """The prefix length at which the target recall is reached, and the recall there. matches: (length, estimated
    similarity, number of matches that share a prefix of that length)."""
    for depth in range(LONGEST, 0, -1):
        have, need = 1.0, 1 / found_at(depth, similarity)
        for d, s, n in matches:
            if d >= depth and s >= similarity - SLACK / 4:
                have, need = have + n, need + n / found_at(depth, max(s, similarity))
        if have / need >= recall or depth <= depth_for(recall, TREES, similarity):
            break
    return depth, have / need


def shingle_sets(texts: list[bytes], n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text in a row, and where each text's begin (one more at the end)."""
    data, offsets = K.joined(texts)
    starts, ends, first = K.words(data, offsets)
    h = K.word_hashes(data, starts, ends)
    sizes = np.diff(first)
    count = np.where(sizes >= n, sizes - n + 1, np.minimum(sizes, 1))
    doc = np.repeat(np.arange(len(texts)), count)
    lo = first[doc] + np.arange(len(doc)) - np.repeat(np.cumsum(count) - count, count)
    hi = np.minimum(lo + n, first[doc + 1])
    s = K.run_hashes(h, lo, hi, n)
    order = np.lexsort((s, doc))
    s, doc = s[order], doc[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (doc[1:] != doc[:-1])
    s, doc = s[new], doc[new]
    return s, np.searchsorted(doc, np.arange(len(texts) + 1))


def set_ids(s: np.ndarray, at: np.ndarray) -> list[bytes]:
    """128 bits per set: its members are sorted, so their bytes are its own."""
    return [xxhash.xxh3_128_digest(s[a:b].tobytes()) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def labels(s: np.ndarray, at: np.ndarray, trees: int = TREES, longest: int = LONGEST) -> np.ndarray:
    """For each set its labels in all trees, a byte per minimum hash; sets must not be empty."""
    rng = np.random.Generator(np.random.PCG64(77))
    half = (s >> np.uint64(32)).astype(np.uint32) ^ s.astype(np.uint32)
    out = np.zeros((len(at) - 1, trees * longest), np.uint8)
    for j in range(trees * longest):
        a, b = (int(x) | 1 for x in rng.integers(1, 1 << 32, 2))
        x = half * np.uint32(a) + np.uint32(b)
        x ^= x >> np.uint32(15)
        x *= np.uint32(0x2C1B3C6D)
        out[:, j] = K.mix(np.minimum.reduceat(x, at[:-1]).astype(np.uint64)) >> np.uint64(56)
    return out


def signatures(docs: DataFrame) -> DataFrame:
    """(doc_id, text_key, node, n, labels) of (doc_id, text, text_key): node stands for the shingle set; labels are empty
    if it is."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = K.utf8(batch.column(1))
            for a, b in K.chunks(texts):
                s, at = shingle_sets(texts[a:b])
                full = np.flatnonzero(np.diff(at) > 0)
                found = [b""] * (b - a)
                for i, x in zip(full.tolist(), labels(s, np.append(at[full], len(s))) if len(full) else (), strict=True):
                    found[i] = x.tobytes()
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), batch.column(2).slice(a, b - a), pa.array(set_ids(s, at), pa.binary()), pa.array(np.diff(at)), pa.array(found, pa.binary())], names=["doc_id", "text_key", "node", "n", "labels"])

    return docs.mapInArrow(trimmed(run), "doc_id long, text_key long, node binary, n long, labels binary")


def _matrix(column, width: int) -> np.ndarray:
    """A binary column whose values all have `width` bytes."""
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, width)


def _shared(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Length of the common prefix of labels, row by row."""
    return np.cumprod(x == y, axis=1, dtype=np.int8).sum(1)


def trie_groups(nodes: DataFrame, least: int) -> DataFrame:
    """nodes: (node, labels). (kind, id, tree, label, a, b, depth): kind 0 links neighbours a and b of a large group,
    1 says that node a is in group `id`, 2 is the first or last row of a stretch, in the order of ids.

    All rows (tree, label, node) in order, cut into stretches of equal size wherever that falls.
    """
    rows = nodes.select("node", F.posexplode(F.transform(F.sequence(F.lit(0), F.lit(TREES - 1)), lambda t: F.substring("labels", t * LONGEST + 1, F.lit(LONGEST)))).alias("tree", "label"))
    rows = rows.repartitionByRange("tree", "label", "node").sortWithinPartitions("tree", "label", "node").select("tree", "label", "node")
    names, kinds = ["kind", "id", "tree", "label", "a", "b", "depth"], [pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int32()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        group, out = part << 32, []
        tree, label, node = np.zeros(0, np.int32), np.zeros((0, LONGEST), np.uint8), []
        chained, last = False, None  # whether the group that is held began as a large one

        def settle(lo: int, hi: int, large: bool) -> None:
            nonlocal group
            if large or hi - lo > GROUP:
                depth = _shared(label[lo : hi - 1], label[lo + 1 : hi]).tolist()
                out.extend((0, None, None, None, node[i], node[i + 1], d) for i, d in zip(range(lo, hi - 1), depth, strict=True))
            elif hi - lo > 1:
                group += 1
                out.extend((1, group, None, label[i].tobytes(), node[i], None, None) for i in range(lo, hi))

        def told() -> pa.RecordBatch:
            got = [pa.array(x, k) for x, k in zip(zip(*out, strict=True) if out else [[]] * 7, kinds, strict=True)]
            out.clear()
            return pa.RecordBatch.from_arrays(got, names=names)

        for batch in batches:
            if not batch.num_rows:
                continue
            new = batch.column(0).to_numpy(), _matrix(batch.column(1), LONGEST), batch.column(2).to_pylist()
            if last is None:
                out.append((2, part * 2, int(new[0][0]), new[1][0].tobytes(), new[2][0], None, None))
            last = int(new[0][-1]), new[1][-1].tobytes(), new[2][-1]
            tree, label, node = np.concatenate((tree, new[0])), np.concatenate((label, new[1])), node + new[2]
            joined = (tree[1:] == tree[:-1]) & (label[1:, :least] == label[:-1, :least]).all(1)
            edge = [0, *(np.flatnonzero(~joined) + 1).tolist()]
            for lo, hi in zip(edge[:-1], edge[1:], strict=True):
                settle(lo, hi, chained and lo == 0)
            chained = chained and len(edge) == 1
            keep = edge[-1]
            if chained or len(node) - keep > GROUP:
                settle(keep, len(node), True)
                chained, keep = True, len(node) - 1
            tree, label, node = tree[keep:], label[keep:], node[keep:]
            yield told()
        if last is not None:
            settle(0, len(node), chained)
            out.append((2, part * 2 + 1, *last, None, None))
            yield told()

    return rows.mapInArrow(trimmed(run), "kind int, id long, tree int, label binary, a binary, b binary, depth int")


def _over_cuts(groups: DataFrame, least: int) -> list[tuple[bytes, bytes, int]]:
    """Links between the last row of a stretch and the first of the next: two rows per task come to the driver."""
    ends = groups.where("kind = 2").orderBy("id").select("tree", "label", "a").collect()
    links = []
    for x, y in zip(ends[1:-1:2], ends[2::2], strict=True):
        depth = next((k for k in range(LONGEST) if x["label"][k] != y["label"][k]), LONGEST)
        if x["tree"] == y["tree"] and depth >= least:
            links.append((bytes(x["a"]), bytes(y["a"]), depth))
    return links


def forest(label: np.ndarray, every: np.ndarray, sizes: np.ndarray, loose: float) -> list[tuple[int, int, int, float]]:
    """(i, j, shared prefix, estimate) of a spanning forest of each group's matches, deepest first. label: the labels in
    the group's tree, every: those in all trees; groups lie one behind the other."""
    at = np.cumsum(sizes) - sizes
    n = sizes * (sizes - 1) // 2
    out = []
    for a, b in K.chunks_of(n, 1 << 17):
        pairs = [np.triu_indices(k, 1) for k in sizes[a:b].tolist()]
        i = np.concatenate([x + o for (x, _), o in zip(pairs, at[a:b].tolist(), strict=True)])
        j = np.concatenate([y + o for (_, y), o in zip(pairs, at[a:b].tolist(), strict=True)])
        alike = (every[i] == every[j]).mean(1)
        depth = _shared(label[i], label[j])
        good = np.flatnonzero(alike >= loose)
        good = good[np.lexsort((j[good], i[good], -depth[good], np.repeat(np.arange(b - a), n[a:b])[good]))]
        root: dict[int, int] = {}

        def find(x: int, root=root) -> int:
            while root.get(x, x) != x:
                root[x] = root.get(root[x], root[x])
                x = root[x]
            return x

        left = dict(zip(range(a, b), (sizes[a:b] - 1).tolist(), strict=True))
        for x, y, d, s, g in zip(i[good].tolist(), j[good].tolist(), depth[good].tolist(), alike[good].tolist(), (np.repeat(np.arange(a, b), n[a:b])[good]).tolist(), strict=True):
            if left[g]:  # else all of the group are joined
                p, q = find(x), find(y)
                if p != q:
                    root[max(p, q)] = min(p, q)
                    left[g] -= 1
                    out.append((x, y, d, s))
    return out


def _matched(members: DataFrame, nodes: DataFrame, loose: float) -> DataFrame:
    """(a, b, depth, alike) of the forests of all groups."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None

        def settle(part: pa.Table) -> pa.RecordBatch:
            part = part.combine_chunks()
            group, node = part.column(0).to_numpy(), part.column(2).to_pylist()
            sizes = np.diff(np.append(np.flatnonzero(np.append(True, group[1:] != group[:-1])), len(group)))
            found = [(node[i], node[j], d, s) for i, j, d, s in forest(_matrix(part.column(1), LONGEST), _matrix(part.column(3), TREES * LONGEST), sizes, loose) if node[i] != node[j]]
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*found, strict=True) if found else [[]] * 4, (pa.binary(), pa.binary(), pa.int32(), pa.float64()), strict=True)], names=["a", "b", "depth", "alike"])

        for batch in batches:
            now = pa.Table.from_batches([batch])
            held = now if held is None else pa.concat_tables([held, now])
            group = held.column(0).to_numpy()
            cut = int(np.searchsorted(group, group[-1])) if len(group) else 0
            if cut:
                yield settle(held.slice(0, cut))
                held = held.slice(cut)
        if held is not None and held.num_rows:
            yield settle(held)

    rows = members.select("id", "label", F.col("a").alias("node")).join(nodes, "node").select("id", "label", "node", "labels")
    return rows.repartition("id").sortWithinPartitions("id").mapInArrow(trimmed(run), "a binary, b binary, depth int, alike double")


def candidates(nodes: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL) -> tuple[DataFrame, int, float]:
    """Links (a, b) whose components hold all candidate pairs, the prefix length that they come from, and the recall
    reached there by its estimate. nodes: (node, labels)."""
    least = depth_for(recall, TREES, similarity)
    groups = checkpointed(trie_groups(nodes, least))
    spark = nodes.sparkSession
    chains = groups.where("kind = 0").select("a", "b", "depth")
    over = _over_cuts(groups, least)
    if over:
        chains = chains.unionByName(spark.createDataFrame(over, "a binary, b binary, depth int"))
    found = _matched(groups.where("kind = 1"), nodes, similarity - SLACK).unionByName(chains.withColumn("alike", F.lit(similarity).cast("double")))
    once = F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")
    found = checkpointed(found.select(*once, "depth", "alike").where("a <> b").groupBy("a", "b").agg(F.max("depth").alias("depth"), F.max("alike").alias("alike")))
    counts = found.groupBy("depth", F.round("alike", 2).alias("alike")).count().collect()  # 8 x 101 rows at most
    depth, reached = shortened([tuple(r) for r in counts], recall, similarity)
    return found.where(F.col("depth") >= depth).select("a", "b"), depth, reached


def _sets(docs: DataFrame) -> DataFrame:
    """(node, comp, blocks, copies, shingles) of asked-for nodes; a document whose set is another's is left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = K.utf8(batch.column(1))
            want = batch.column(2).to_pylist()
            for a, b in K.chunks(texts):
                s, at = shingle_sets(texts[a:b])
                ok = np.array([i for i, x in enumerate(set_ids(s, at)) if x == want[a + i]], np.int64)
                take = pa.array(ok + a)
                yield pa.RecordBatch.from_arrays([*[batch.column(i).take(take) for i in (2, 3, 4, 5)], pa.array([s[at[i] : at[i + 1]].tobytes() for i in ok], pa.binary())], names=["node", "comp", "blocks", "copies", "shingles"])

    return docs.mapInArrow(trimmed(run), "node binary, comp binary, blocks long, copies long, shingles binary")


def intersections(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of all pairs of sets, by products of their incidence over shared members."""
    if len(sets) == 2:
        both = np.intersect1d(*sets, assume_unique=True).size
        return np.array([[len(sets[0]), both], [both, len(sets[1])]])
    every = np.concatenate(sets)
    row = np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    order = np.argsort(every, kind="stable")
    every, row = every[order], row[order]
    new = np.concatenate(([True], every[1:] != every[:-1]))
    column = np.cumsum(new) - 1
    shared = np.bincount(column)[column] > 1
    row, column = row[shared], column[shared]
    out = np.zeros((len(sets), len(sets)), np.float32)
    if len(row):
        column = np.cumsum(np.concatenate(([0], column[1:] != column[:-1])))
        for lo in range(0, int(column[-1]) + 1, 4096):
            a, b = np.searchsorted(column, [lo, lo + 4096])
            m = np.zeros((len(sets), int(column[b - 1]) - lo + 1), np.float32)
            m[row[a:b], column[a:b] - lo] = 1
            out += m @ m.T
    return out.astype(np.int64)


def verify_tile(node: list[bytes], copies: np.ndarray, sets: list[np.ndarray], side: np.ndarray | None, similarity: float) -> tuple[np.ndarray, np.ndarray, list[tuple[bytes, bytes]]]:
    """Texts and documents that each node is linked to, and a spanning forest of the links. side: count only pairs across."""
    size = np.array([len(x) for x in sets])
    both = intersections(sets)
    linked = both >= similarity * (size[:, None] + size[None, :] - both) - 1e-9
    np.fill_diagonal(linked, False)
    if side is not None:
        linked &= side[:, None] != side[None, :]
    root = list(range(len(sets)))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    forest = []
    for i, j in zip(*np.nonzero(np.triu(linked)), strict=True):
        a, b = find(int(i)), find(int(j))
        if a != b:
            root[max(a, b)] = min(a, b)
            forest.append((node[i], node[j]))
    return linked.sum(1), linked @ copies, forest


def _tiles(sets: DataFrame, similarity: float) -> DataFrame:
    """(node, other, texts, docs): link counts of nodes (other null) and links of a spanning forest (counts null)."""
    block = F.pmod(F.xxhash64("node"), F.col("blocks"))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    dealt = sets.withColumn("own", block).withColumn("x", other).select("comp", F.least("own", "x").alias("i"), F.greatest("own", "x").alias("j"), "own", "node", "copies", "shingles")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []

        def settle() -> pa.RecordBatch:
            out: list = [[], [], [], []]
            if len(held) > 1:
                i, j = held[0][1], held[0][2]
                seen: dict = {}
                for r in held:
                    seen.setdefault(r[4], r)
                rows = list(seen.values())
                if len(rows) > 1:
                    node = [r[4] for r in rows]
                    side = np.array([r[3] for r in rows]) if i != j else None
                    texts, docs, forest = verify_tile(node, np.array([r[5] for r in rows]), [np.frombuffer(r[6], np.uint64) for r in rows], side, similarity)
                    for k in np.flatnonzero(texts).tolist():
                        for o, x in zip(out, (node[k], None, int(texts[k]), int(docs[k])), strict=True):
                            o.append(x)
                    for a, b in forest:
                        for o, x in zip(out, (a, b, None, None), strict=True):
                            o.append(x)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, (pa.binary(), pa.binary(), pa.int64(), pa.int64()), strict=True)], names=["node", "other", "texts", "docs"])

        for batch in batches:
            for r in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if held and held[0][:3] != r[:3]:
                    yield settle()
                held.append(r)
        if held:
            yield settle()

    return dealt.repartition("comp", "i", "j").sortWithinPartitions("comp", "i", "j").mapInArrow(trimmed(run), "node binary, other binary, texts long, docs long")


def jaccard_classes(docs: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL) -> DataFrame:
    """(doc_id, text_key, class_id, n_links, n_text_links, n_copies), a row per document: class_id is the least doc_id of
    the documents that links join; text_key (a hash of the text) tells rows apart that share a doc_id.

    n_links counts the other documents with Jaccard similarity of at least the threshold (copies too), n_text_links the
    different shingle sets among them.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id IS NOT NULL").withColumn("text_key", F.xxhash64("text"))
    signed = checkpointed(signatures(docs))
    nodes = signed.where("n > 0").groupBy("node").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"))
    one_each = signed.where("n > 0").join(nodes.select("node", F.col("first_id").alias("doc_id")), ["node", "doc_id"], "left_semi").select("node", "labels")
    links, _, _ = candidates(one_each, similarity, recall)
    near = components(links)
    near = checkpointed(near.unionByName(near.select(F.col("root").alias("node"), "root")).distinct())
    blocks = near.groupBy("root").agg(F.ceil(F.count("*") / BLOCK).cast("long").alias("blocks"))
    asked = near.join(blocks, "root").join(nodes, "node").select("first_id", "node", F.col("root").alias("comp"), "blocks", "copies")
    found = docs.join(asked, docs["doc_id"] == asked["first_id"]).select("doc_id", "text", "node", "comp", "blocks", "copies")
    checked = checkpointed(_tiles(_sets(found), similarity))
    classes = components(checked.where("other IS NOT NULL").select(F.col("node").alias("a"), F.col("other").alias("b")))
    degrees = checked.where("other IS NULL").groupBy("node").agg(F.sum("texts").alias("texts"), F.sum("docs").alias("docs"))
    labelled = nodes.join(degrees, "node", "left").join(classes, "node", "left").withColumn("root", F.coalesce("root", "node"))
    least = labelled.groupBy("root").agg(F.min("first_id").alias("class_id"))
    known = labelled.join(least, "root").select("node", "class_id", "copies", F.coalesce("texts", F.lit(0)).alias("texts"), F.coalesce("docs", F.lit(0)).alias("docs"))
    full = signed.where("n > 0").select("doc_id", "text_key", "node").join(known, "node").select("doc_id", "text_key", "class_id", (F.col("docs") + F.col("copies") - 1).alias("n_links"), F.col("texts").alias("n_text_links"), F.col("copies").alias("n_copies"))
    zero = F.lit(0).cast("long")
    empty = signed.where("n = 0").select("doc_id", "text_key", F.col("doc_id").alias("class_id"), zero.alias("n_links"), zero.alias("n_text_links"), (zero + 1).alias("n_copies"))
    return full.unionByName(empty)


def one_of_each_class(docs: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL) -> DataFrame:
    """The document of least doc_id of each class, with all its columns.

    Where rows share that doc_id, the one of least text_key stays, and of equal texts the row of least other columns.
    """
    classes = jaccard_classes(docs, similarity, recall).where("doc_id = class_id")
    kept = classes.groupBy("class_id", "text_key").agg(F.count("*").alias("rows")).groupBy("class_id").agg(F.min(F.struct("text_key", "rows")).alias("kept"))
    own = docs.select(F.struct(*docs.columns).alias("row"), F.col("doc_id").cast("long").alias("class_id"), F.xxhash64(F.col("text").cast("string")).alias("text_key"))
    found = own.join(kept.select("class_id", "kept.*"), ["class_id", "text_key"])
    first = F.row_number().over(Window.partitionBy("class_id").orderBy(F.to_json("row")))
    repeated = found.where("rows > 1").withColumn("first", first).where("first = 1")  # rows that occur several times: few, as a rule none
    return found.where("rows = 1").select("row.*").unionByName(repeated.select("row.*"))


def op2_jaccard_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_classes(table(spark, sf_dir, "documents")).drop("text_key")


OP2_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
sh AS (
  SELECT DISTINCT doc_id, array_to_string(ws[i:i + least(len(ws), 5) - 1], ' ') AS s
  FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 4, least(len(ws), 1)) + 1)) AS i FROM w)),
n AS (SELECT doc_id, count(*) AS n, string_agg(s, chr(10) ORDER BY s) AS body FROM sh GROUP BY doc_id),
both_ AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY ALL),
pairs AS (SELECT x, y FROM both_ JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE k >= 0.8 * (p.n + q.n - k) - 1e-9),
reach AS (SELECT doc_id AS x, doc_id AS y FROM w UNION SELECT r.x, p.y FROM reach r JOIN pairs p ON p.x = r.y),
cls AS (SELECT x AS doc_id, min(y) AS class_id FROM reach GROUP BY x),
deg AS (SELECT p.x AS doc_id, count(*) AS n_links, count(DISTINCT CASE WHEN b.body <> a.body THEN b.body END) AS n_text_links, count(CASE WHEN b.body = a.body THEN 1 END) AS same
  FROM pairs p JOIN n a ON a.doc_id = p.x JOIN n b ON b.doc_id = p.y GROUP BY p.x)
SELECT doc_id, class_id, coalesce(n_links, 0) AS n_links, coalesce(n_text_links, 0) AS n_text_links, coalesce(same, 0) + 1 AS n_copies
FROM cls LEFT JOIN deg USING (doc_id)
"""
