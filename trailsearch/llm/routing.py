"""Finds repeated windows across all documents: blocks of whole documents first, then blocks of equal grams.

Used by the two substring operators; they differ in units (words or bytes), window length and kernel (factoring, suffix
sorting). The kernel decides every window, on contents; hashes only route.

1. A task takes blocks of whole documents of about LOCAL bytes. Windows are grouped by the gram they select
   (`textkit.anchors`): equal windows select equal grams, so only stretches whose grams occur twice in the block can
   hold repeats there. The kernel factors or sorts these stretches, as long as they are, and marks the windows that
   start earlier in the block. Groups that are not marked as a whole go on, as (gram, block, document, place).
2. One exchange by gram, streamed in its order. A gram that several blocks have is asked for; one that a single block
   has cannot hold a further repeat.
3. The asked-for content is cut from the texts and sent to its gram's block, where equal contents are put together
   (compared byte by byte) and the kernel judges the different ones. A block ends in memory, so a gram that very many
   groups have (a phrase amid ever different text) is split first: its windows are grouped anew by longer grams, at
   last by whole windows. Equal windows still meet, different ones spread over all tasks.

Hashes and positions of about 2 / (window - gram) of the units travel, contents of asked-for groups, and texts once (the
exchange of texts is reused by the last step). Long documents are taken in slices that share window - 1 units. Every
step is recomputed from its inputs if an executor is lost.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as K
from .common import trimmed

#: (first window, windows) in one long each: 15 bits hold the number of windows.
_COUNT_BITS = 15
_MOST = (1 << _COUNT_BITS) - 1
#: Bytes of a gram's hash that travel: enough to tell a million million grams apart but for a few in a thousand.
_ROUTE = np.uint64((1 << 48) - 1)
#: Bytes of the documents that are judged together in the first step; longer texts are sliced.
LOCAL = 1 << 23
#: Bytes of content that a kernel gets at a time in the last step; the groups of one gram stay together.
BLOCK = 1 << 19
#: Groups of one gram above which its windows are grouped by the second and the third gram.
HOT = (2_000, 20_000)


@dataclass(frozen=True)
class Kind:
    """units(texts) -> unit hashes and the number of each text's first unit; cutter(text)(lo, hi) -> bytes of units
    lo..hi (none where the text has fewer); sliced(text, bytes, overlap) -> pieces of a long text with the number of each one's first unit;
    kernel(parts, doc, lo, count) -> for all windows of different parts in a row, which start in an earlier place."""

    window: int
    grams: tuple[int, int, int]
    units: Callable
    cutter: Callable
    sliced: Callable
    kernel: Callable
    within: bool  # whether a repeat within one document counts


def _firsts(*keys: np.ndarray) -> np.ndarray:
    """Marks the first of each run of equal keys."""
    new = np.ones(len(keys[0]), bool)
    new[1:] = False
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    return new


def _spread(count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For runs of the given lengths in a row: the run of each element, and its place there."""
    run = np.repeat(np.arange(len(count)), count)
    return run, np.arange(len(run)) - np.repeat(np.cumsum(count) - count, count)


def _unpacked(pack: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return pack >> _COUNT_BITS, pack & _MOST


def _runs(doc: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Single windows as (doc, pack) of runs."""
    order = np.lexsort((start, doc))
    doc, start = doc[order], start[order]
    new = _firsts(doc, start - np.arange(len(start)))
    new |= np.arange(len(doc)) % _MOST == 0  # a run's length fits its bits
    first = np.flatnonzero(new)
    return doc[first], start[first] << _COUNT_BITS | np.diff(np.append(first, len(doc)))


def merged(parts: list[bytes], doc: np.ndarray, lo: np.ndarray, within: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(heads, content, later): the parts that stand for each different content, in its earliest place; each part's
    content as a number; and which parts repeat, as a whole, an earlier place's content."""
    seen: dict[bytes, int] = {}
    content = np.fromiter((seen.setdefault(p, len(seen)) for p in parts), np.int64, len(parts))
    order = np.lexsort((lo, doc, content))
    heads = order[_firsts(content[order])]
    head = heads[content]
    later = (doc > doc[head]) | ((doc == doc[head]) & (lo > lo[head]) if within else False)
    return heads, content, later


def judged(parts: list[bytes], doc: np.ndarray, lo: np.ndarray, count: np.ndarray, kind: Kind) -> np.ndarray:
    """For all windows of all parts in a row, which start earlier elsewhere. Each content goes into the kernel once."""
    heads, content, later = merged(parts, doc, lo, kind.within)
    flags = kind.kernel([parts[i] for i in heads.tolist()], doc[heads], lo[heads], count[heads])
    at = np.cumsum(count[heads]) - count[heads]
    part, place = _spread(count)
    return flags[at[content[part]] + place] | later[part]


def _rows(*columns, names: tuple[str, ...]) -> Iterator[pa.RecordBatch]:
    yield from pa.Table.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in columns], names=list(names)).to_batches(max_chunksize=50_000)


def _blocks_of_documents(ids: np.ndarray, texts: list[bytes], kind: Kind) -> Iterator[tuple[np.ndarray, np.ndarray, list[bytes]]]:
    """(doc_id, number of the first unit, text) of whole documents, or slices of long ones, about LOCAL bytes at a time."""
    base: list[int] = []
    doc: list[int] = []
    held: list[bytes] = []
    size = 0
    for i, t in zip(ids.tolist(), texts, strict=True):
        for first, piece in kind.sliced(t, LOCAL, kind.window - 1) if len(t) > LOCAL else ((0, t),):
            if held and size + len(piece) > LOCAL:
                yield np.array(doc, np.int64), np.array(base, np.int64), held
                doc, base, held, size = [], [], [], 0
            doc.append(i)
            base.append(first)
            held.append(piece)
            size += len(piece)
    if held:
        yield np.array(doc, np.int64), np.array(base, np.int64), held


def local_repeats(doc: np.ndarray, base: np.ndarray, texts: list[bytes], kind: Kind) -> tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, ...]]:
    """Runs (doc, pack) of windows that start earlier in this block of documents, and what is left of the groups
    (gram, doc, pack)."""
    found = []
    for a, b in K.chunks(texts):  # small tables, which stay in the cache
        text, lo, count, fp = K.anchors(*kind.units(texts[a:b]), kind.window, kind.grams[0])
        found.append((text + a, lo, count, fp & _ROUTE))
    text, lo, count, fp = (np.concatenate(x) for x in zip(*found, strict=True))
    order = np.argsort(fp, kind="stable")
    new = _firsts(fp[order]) if len(fp) else np.zeros(0, bool)
    size = np.diff(np.append(np.flatnonzero(new), len(fp)))
    twice = np.zeros(len(fp), bool)
    twice[order] = np.repeat(size > 1, size)
    at = np.flatnonzero(twice)
    known = np.zeros(0, np.int64), np.zeros(0, np.int64)
    start = base[text] + lo
    if len(at):
        t, a, n = text[at], lo[at], count[at]
        stretch = np.flatnonzero(_firsts(t, a - (np.cumsum(n) - n)))  # groups that follow each other, in one part
        windows = np.add.reduceat(n, stretch)
        parts, cut, last = [], None, -1
        for i, x, k in zip(t[stretch].tolist(), a[stretch].tolist(), windows.tolist(), strict=True):
            if i != last:
                cut, last = kind.cutter(texts[i]), i
            parts.append(cut(x, x + k + kind.window - 1))
        flags = judged(parts, doc[t[stretch]], start[at[stretch]], windows, kind)
        group, place = _spread(n)
        known = _runs(doc[t[group[flags]]], start[at[group[flags]]] + place[flags])
        open_ = np.flatnonzero(~flags)
        of = group[open_]
        lower, upper = np.searchsorted(of, np.arange(len(at))), np.searchsorted(of, np.arange(len(at)), "right")
        left = upper > lower
        one, two = place[open_[lower[left]]], place[open_[upper[left] - 1]]
        count[at] = 0
        start[at[left]] += one
        count[at[left]] = two - one + 1
    rest = count > 0
    return known, (fp[rest].view(np.int64), doc[text[rest]], start[rest] << _COUNT_BITS | count[rest])


def _groups(docs: DataFrame, kind: Kind) -> DataFrame:
    """(route, block, doc, pack): groups of windows by gram, or, where block is null, runs that are known to repeat."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = TaskContext.get().partitionId() << 32
        for batch in batches:
            ids, texts = batch.column(0).to_numpy(zero_copy_only=False), K.utf8(batch.column(1))
            for part in _blocks_of_documents(ids, texts, kind):
                (doc, pack), (fp, own, rest) = local_repeats(*part, kind)
                block += 1
                yield from _rows(fp, np.full(len(fp), block), own, rest, names=("route", "block", "doc", "pack"))
                yield from _rows(K.mix(doc.astype(np.uint64)).view(np.int64), pa.nulls(len(doc), pa.int64()), doc, pack, names=("route", "block", "doc", "pack"))

    return docs.where("doc_id IS NOT NULL").select("doc_id", "text").mapInArrow(trimmed(run), "route long, block long, doc long, pack long")


def _asked(dealt: DataFrame) -> DataFrame:
    """(doc, pack, gram, level) of groups, dealt by gram, whose content is to be compared in that gram's block, or, from
    level 1 on, in blocks of its longer grams. A gram's rows are held until they are HOT."""
    names = ("doc", "pack", "gram", "level")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 4

        def told(route, block, doc, pack) -> Iterator[pa.RecordBatch]:
            new = _firsts(route)
            size = np.diff(np.append(np.flatnonzero(new), len(route)))
            first = np.repeat(block[new], size)
            several = np.repeat(np.bitwise_or.reduceat(block != first, np.flatnonzero(new)), size)
            level = np.searchsorted(HOT, size)  # 0 up to the first bound, then 1, then 2
            several |= np.repeat(level == len(HOT), size)
            yield from _rows(doc[several], pack[several], route[several], np.repeat(level, size)[several], names=names)

        over = None  # a gram with more rows than can be held: its further rows go on at once
        for batch in batches:
            rest = batch.filter(batch.column(1).is_valid())
            if not rest.num_rows:
                continue
            now = [np.concatenate((h, rest.column(i).to_numpy())) for i, h in enumerate(held)]
            if over is not None:
                k = int(np.searchsorted(now[0], over, "right"))
                yield from _rows(now[2][:k], now[3][:k], now[0][:k], np.full(k, len(HOT)), names=names)
                now = [x[k:] for x in now]
                if not len(now[0]):
                    held = now
                    continue
                over = None
            cut = int(np.searchsorted(now[0], now[0][-1]))
            if cut:
                yield from told(*(x[:cut] for x in now))
            held = [x[cut:] for x in now]
            if len(held[0]) > HOT[-1]:
                yield from told(*held)
                over, held = held[0][0], [x[:0] for x in held]
        if len(held[0]):
            yield from told(*held)

    return dealt.sortWithinPartitions("route").mapInArrow(trimmed(run), "doc long, pack long, gram long, level long")


def _known(dealt: DataFrame) -> DataFrame:
    """(doc, pack) of the runs that are known to repeat. A kernel, as a filter would move below the exchange, which could
    then not be shared."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(batch.column(1).is_null()).select(["doc", "pack"])

    return dealt.mapInArrow(run, "doc long, pack long")


def _content(texts: DataFrame, asked: DataFrame, kind: Kind) -> DataFrame:
    """(gram, doc, pack, part): the units that an asked-for group's windows cover; part null: a run known to repeat."""
    per_doc = asked.groupBy(F.col("doc").alias("deal")).agg(F.collect_list(F.struct("pack", "gram", "level")).alias("asked"))
    names = ("gram", "doc", "pack", "part")

    def split(parts: list[bytes], doc: np.ndarray, lo: np.ndarray, level: int) -> Iterator[pa.RecordBatch]:
        """Groups of a hot gram by a longer one; those whose content the batch has earlier are known to repeat."""
        for a, b in K.chunks(parts):
            part, at, count, fp = K.anchors(*kind.units(parts[a:b]), kind.window, kind.grams[level])
            cuts = [kind.cutter(p) for p in parts[a:b]]
            cut = [cuts[i](x, x + n + kind.window - 1) for i, x, n in zip(part.tolist(), at.tolist(), count.tolist(), strict=True)]
            own, start = doc[a:b][part], lo[a:b][part] + at
            later = merged(cut, own, start, kind.within)[2]
            same = np.flatnonzero(~later)
            yield from _rows(fp[same].view(np.int64), own[same], start[same] << _COUNT_BITS | count[same], pa.array([cut[i] for i in same.tolist()], pa.binary()), names=names)
            d, p = own[later], start[later] << _COUNT_BITS | count[later]
            yield from _rows(K.mix(d.astype(np.uint64)).view(np.int64), d, p, pa.nulls(len(d), pa.binary()), names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), K.utf8(batch.column(1))
            lists = batch.column(2)
            flat, at = lists.flatten(), lists.offsets.to_numpy() - lists.offsets[0].as_py()
            pack, gram, level = (flat.field(i).to_numpy(zero_copy_only=False) for i in range(3))
            doc = np.repeat(np.array(ids, np.int64), np.diff(at))
            lo, count = _unpacked(pack)
            parts: list[bytes] = []
            size, sent = 0, 0
            for i, text in enumerate(texts):
                cut = kind.cutter(text)
                for j in range(at[i], at[i + 1]):
                    parts.append(cut(lo[j], lo[j] + count[j] + kind.window - 1))
                    size += len(parts[-1])
                    if size < LOCAL and (i + 1 < len(texts) or j + 1 < at[i + 1]):
                        continue
                    now = slice(sent, j + 1)
                    for k in range(len(kind.grams)):
                        of = np.array([x for x in np.flatnonzero(level[now] == k).tolist() if parts[x]], np.int64)
                        some = [parts[x] for x in of.tolist()]
                        if k == 0:
                            yield from _rows(gram[now][of], doc[now][of], pack[now][of], pa.array(some, pa.binary()), names=names)
                        elif some:
                            yield from split(some, doc[now][of], lo[now][of], k)
                    parts, size, sent = [], 0, j + 1

    return texts.join(per_doc, "deal").select("doc_id", "text", "asked").mapInArrow(trimmed(run), "gram long, doc long, pack long, part binary")


def _compared(content: DataFrame, kind: Kind) -> DataFrame:
    """(doc, pack): runs of windows that the kernel found to start earlier elsewhere."""

    def judge(table: pa.Table) -> Iterator[pa.RecordBatch]:
        doc, pack = (table.column(i).to_numpy() for i in (1, 2))
        lo, count = _unpacked(pack)
        flags = judged(table.column(3).to_pylist(), doc, lo, count, kind)
        part, place = _spread(count)
        yield from _rows(*_runs(doc[part[flags]], lo[part[flags]] + place[flags]), names=("doc", "pack"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, full = [], 0, BLOCK
        for batch in batches:  # in the order of grams: a block ends where a gram ends
            known = batch.column(3).is_null()
            done, batch = batch.filter(known), batch.filter(pc.invert(known))
            if done.num_rows:
                yield done.select(["doc", "pack"])
            for a in range(0, batch.num_rows, 2_000):
                held.append(batch.slice(a, 2_000))
                size += held[-1].nbytes
                if size < full:
                    continue
                table = pa.Table.from_batches(held)
                gram = table.column(0).to_numpy()
                cut = int(np.searchsorted(gram, gram[-1]))
                if cut:
                    yield from judge(table.slice(0, cut))
                    held = table.slice(cut).combine_chunks().to_batches()
                    size = sum(b.nbytes for b in held)
                full = max(BLOCK, 2 * size)
        if held:
            yield from judge(pa.Table.from_batches(held))

    return content.repartition("gram").sortWithinPartitions("gram").mapInArrow(trimmed(run), "doc long, pack long")


def repeats(docs: DataFrame, kind: Kind, carry: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """(texts, spans): the texts dealt by doc_id, and for each document with repeats the packed runs of windows.

    carry: columns that travel with the texts, in one struct, so that the exchange can still be shared.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.struct(*carry, F.lit(0).alias("_")).alias("carried"))
    # a key that is never null: else the joins below filter the texts differently and cannot share one exchange
    dealt = texts.withColumn("deal", F.coalesce("doc_id", F.lit(-(1 << 63)).cast("long"))).repartition("deal")
    groups = _groups(texts, kind).repartition("route")
    compared = _compared(_content(dealt, _asked(groups), kind), kind)
    runs = _known(groups).unionByName(compared)
    return dealt, runs.groupBy(F.col("doc").alias("deal")).agg(F.collect_list("pack").alias("runs"))


def removed(n: int, runs: np.ndarray, window: int) -> np.ndarray:
    """Which of n units the packed runs of windows cover."""
    return K.covered(n, *_unpacked(runs), window)


def applied(dealt: DataFrame, spans: DataFrame, keep: Callable, schema: str) -> DataFrame:
    """keep(ids, texts, runs, carried) -> RecordBatch, for batches of documents with their runs of repeated windows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(2)
            flat, at = lists.flatten().to_numpy(zero_copy_only=False), lists.offsets.to_numpy() - lists.offsets[0].as_py()
            yield keep(batch.column(0), K.utf8(batch.column(1)), [flat[at[i] : at[i + 1]] for i in range(batch.num_rows)], batch.column(3))

    empty = F.array().cast("array<bigint>")
    return dealt.join(spans, "deal", "left").select("doc_id", "text", F.coalesce(F.when(F.col("doc_id").isNotNull(), F.col("runs")), empty).alias("runs"), "carried").mapInArrow(trimmed(run), schema)
