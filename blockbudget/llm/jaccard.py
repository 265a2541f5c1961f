"""Exact near-duplicate join on word shingles: keyed buckets, count-vector R-trees, exact checks.

1. Every text becomes a set of 5-word shingles; equal sets fall into one class.
2. Two sets of at most k differing elements, hashed into g > k groups, agree on g - k whole
   groups. Of these the fullest is among the k + 1 fullest groups of either set, so each class gives
   one key for the content of each of those, for its own size band and for the band below if it can be the larger
   partner there; groups of one element, on which unlike texts agree by chance, hardly occur among them. Sets so uneven
   that all agreeing groups might be empty ones give keys of their least elements besides (the share that every partner must meet).
3. In each bucket of equal keys a pivot is drawn, by one of PIVOTS orders of all sets, so that a group of near
   copies meets the same few pivots in all the buckets it shares; members that the bound of the parity maps
   lets pass are checked against it exactly. The links give first components.
4. In buckets that still hold several components, members outside the largest are searched in
   R-trees over blocks of the bucket by count vectors; pairs of one component are passed over, the rest that
   the parity maps let pass, too, is checked exactly. So whole sets move only for pairs that are all but near duplicates.

No pair is lost, whatever the size of a bucket: blocks bound memory, not the work.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, mix64, settle
from .components import components
from .parity import least_difference, parity_bits
from .rtree import CountTree, count_vector, pack_vector, unpack
from .shingles import shingle_set

#: Ratio of neighbouring size bands.
BAND = 1.7
#: Orders of sets by which pivots are drawn; a set forms few more pairs with pivots than this within a group of near copies.
PIVOTS = 8
#: Rows of a bucket that one R-tree holds, and rows that search it at once.
BLOCK = 1024
#: Sets, and elements of sets, that are checked together in one task; larger clusters of candidate pairs are cut into blocks.
CLUSTER, CLUSTER_ELEMENTS = 1_000, 4_000_000
#: Up to so many ids, with one more number each, or half as many with three more, are broadcast (16 MB of data, some 40 MB as a hash table); beyond, both sides are shuffled.
BROADCAST_IDS = 1_000_000


def _band_edges() -> np.ndarray:
    edges = [1]
    while edges[-1] < 1 << 40:
        edges.append(max(edges[-1] + 1, int(np.ceil(edges[-1] * BAND))))
    return np.array(edges)


_EDGES = _band_edges()


def bucket_keys(elements: np.ndarray, percent: int = 80) -> np.ndarray:
    """Keys of which two sets with Jaccard similarity of ``percent`` or more have one in common."""
    n = len(elements)
    if n == 0:
        return np.empty(0, np.uint64)
    band = int(np.searchsorted(_EDGES, n, "right")) - 1
    keys, uneven = [], False
    for j in (band, band - 1):
        if j < 0:
            continue
        top = int(_EDGES[j + 1]) - 1
        large = top * 100 // percent
        if n > large:
            continue
        # |A|+|B| - 2|A&B| at the bound
        k = (top + large) * (100 - percent) // (100 + percent)
        groups = k + 1 + max(1, k * 3 // 10)
        # groups are ranges of the hashes, so sorted elements lie group by group
        g = ((elements >> np.uint64(32)) * np.uint64(groups)) >> np.uint64(32)
        first = np.flatnonzero(np.r_[True, g[1:] != g[:-1]])
        content = np.add.reduceat(elements, first)
        found = mix64(content, 3) ^ mix64(g[first] + np.uint64(j << 40), 5)
        if len(first) > k + 1:
            # the fullest groups, and of equally full ones those of the largest keys, so that both partners put them in one order
            full = np.minimum(np.diff(first, append=n), 255).astype(np.uint64)
            found = found[np.argpartition(full << np.uint64(56) | found >> np.uint64(8), len(first) - k - 1)[len(first) - k - 1 :]]
        keys.append(found)
        uneven |= len(first) <= k
    if uneven:
        least = elements[: n - -(-n * percent // 100) + 1]
        keys.append(mix64(least, 43))
    return np.unique(np.concatenate(keys))


def _digest(s: np.ndarray) -> int:
    return int(s.sum(dtype=np.uint64).astype(np.int64))


def _describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n, d0, vec, odd = [], [], [], []
        for text in batch.column(1).to_pylist():
            s = shingle_set(text)
            n.append(len(s)), d0.append(_digest(s)), vec.append(pack_vector(count_vector(s)) if len(s) else b""), odd.append(parity_bits(s) if len(s) else b"")
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(d0, pa.int64()), pa.array(vec, pa.binary()), pa.array(odd, pa.binary())], ["doc_id", "n_shingles", "d0", "vec", "odd"])


def _emit_keys(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["key", "id"]
        for batch in batches:
            seen, keys, owners, held = set(), [], [], 0
            for text in batch.column(0).to_pylist():
                s = shingle_set(text)
                if len(s) and (d := _digest(s)) not in seen:
                    seen.add(d)
                    keys.append(bucket_keys(s, percent).view(np.int64))
                    owners.append(np.full(len(keys[-1]), d))
                    held += len(keys[-1])
                if held > 500_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys)), pa.array(np.concatenate(owners))], names)
                    keys, owners, held = [], [], 0
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys)), pa.array(np.concatenate(owners))], names)

    return run


#: Rows of one key kept over from batch to batch; a longer run is cut, and its pivot carried on.
_CARRY = 100_000


def _shared_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows sorted by key: those of keys with two members or more, each with its bucket's pivot."""
    key, own = np.empty(0, np.int64), np.empty(0, np.int64)

    def flush(key, own):
        order = np.lexsort((own, key))
        key, own = key[order], own[order]
        once = np.r_[True, (key[1:] != key[:-1]) | (own[1:] != own[:-1])]
        key, own = key[once], own[once]
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        length = np.diff(np.r_[first, len(key)])
        rank = mix64(own.view(np.uint64) ^ mix64(key.view(np.uint64) % np.uint64(PIVOTS), 29), 17)
        at = np.flatnonzero(rank == np.repeat(np.minimum.reduceat(rank, first), length))
        pivot = np.repeat(own[at], length)  # ranks of a key are distinct, as its members are
        many = np.repeat(length > 1, length)
        return pa.RecordBatch.from_arrays([pa.array(key[many]), pa.array(own[many]), pa.array(pivot[many])], ["key", "id", "pivot"]), pivot

    for batch in batches:
        key = np.concatenate([key, batch.column(0).to_numpy(zero_copy_only=False)])
        own = np.concatenate([own, batch.column(1).to_numpy(zero_copy_only=False)])
        if not len(key):
            continue
        end = int(np.searchsorted(key, key[-1]))
        if end:
            yield flush(key[:end], own[:end])[0]
            key, own = key[end:], own[end:]
        if len(key) > _CARRY:
            out, pivot = flush(key, own)
            yield out
            key, own = key[:1], pivot[:1]
    if len(key):
        yield flush(key, own)[0]


def _bounded(percent: int):
    """Of pairs (a, b, sizes, parity maps) those that the sizes and the least difference let pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, na, nb = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1, 2, 3))
            apart = np.fromiter(map(least_difference, batch.column(4).to_pylist(), batch.column(5).to_pylist()), np.int64, len(a))
            ok = (apart * (100 + percent) <= (100 - percent) * (na + nb)) & (np.minimum(na, nb) * 100 >= percent * np.maximum(na, nb))
            yield pa.RecordBatch.from_arrays([pa.array(a[ok]), pa.array(b[ok])], ["a", "b"])

    return run


def _passing(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) of classes that may be near duplicates."""
    maps = classes.select("id", "n", "odd")
    x, y = maps.toDF("a", "na", "va"), maps.toDF("b", "nb", "vb")
    return pairs.join(x, "a").join(y, "b").select("a", "b", "na", "nb", "va", "vb").mapInArrow(_bounded(percent), "a long, b long")


def _open_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows (key, id, comp) sorted by key: those of keys with several components.

    ``asks``: outside the bucket's largest component; ``blocks`` and ``chunks``: how many parts its
    rows, and its asking rows, are dealt into. Rows of a key with more than are kept over come
    out with blocks -1, to be counted by aggregation.
    """
    key, own, comp = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64)
    names, running = ["key", "id", "comp", "asks", "blocks", "chunks"], None

    def flush(key, own, comp):
        order = np.lexsort((comp, key))
        key, own, comp = key[order], own[order], comp[order]
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        rows = np.diff(np.r_[first, len(key)])
        part = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (comp[1:] != comp[:-1])])
        size = np.diff(np.r_[part, len(key)])
        bucket = np.searchsorted(first, part, "right") - 1
        top = np.zeros(len(first), np.int64)
        np.maximum.at(top, bucket, size)
        leads = np.flatnonzero(size == top[bucket])
        lead = np.full(len(first), -1)
        lead[bucket[leads[::-1]]] = leads[::-1]
        which = np.repeat(np.arange(len(part)), size)
        of = np.repeat(np.arange(len(first)), rows)
        asks = which != lead[of]
        open_ = (top < rows)[of]
        blocks, chunks = -(-rows // BLOCK), np.maximum(-(-(rows - top) // BLOCK), 1)
        cols = [key, own, comp, asks, blocks[of], chunks[of]]
        return pa.RecordBatch.from_arrays([pa.array(c[open_]) for c in cols], names)

    def marked(key, own, comp):
        n = len(key)
        return pa.RecordBatch.from_arrays([pa.array(key), pa.array(own), pa.array(comp), pa.array(np.zeros(n, bool)), pa.array(np.full(n, -1)), pa.array(np.full(n, -1))], names)

    for batch in batches:
        key, own, comp = (np.concatenate([x, batch.column(i).to_numpy(zero_copy_only=False)]) for i, x in enumerate((key, own, comp)))
        if not len(key):
            continue
        if running is not None:
            more = int(np.searchsorted(key, running, "right"))
            if more:
                yield marked(key[:more], own[:more], comp[:more])
                key, own, comp = key[more:], own[more:], comp[more:]
            if not len(key):
                continue
            running = None
        end = int(np.searchsorted(key, key[-1]))
        if end:
            yield flush(key[:end], own[:end], comp[:end])
            key, own, comp = key[end:], own[end:], comp[end:]
        if len(key) > _CARRY:
            running = key[0]
            yield marked(key, own, comp)
            key, own, comp = key[:0], own[:0], comp[:0]
    if len(key):
        yield flush(key, own, comp)


def _counted(rows: DataFrame) -> DataFrame:
    """The same for keys too large for a task's memory, by aggregation."""
    sizes = rows.groupBy("key", "comp").agg(F.count("*").alias("c"))
    buckets = sizes.groupBy("key").agg(F.sum("c").alias("rows"), F.max(F.struct("c", "comp")).alias("top")).filter("top.c < rows")
    return rows.select("key", "id", "comp").join(buckets, "key").select(
        "key", "id", "comp", (F.col("comp") != F.col("top.comp")).alias("asks"), F.ceil(F.col("rows") / BLOCK).alias("blocks"), F.ceil((F.col("rows") - F.col("top.c")) / BLOCK).alias("chunks")
    )


def _search_blocks(percent: int):
    """Rows sorted by (key, block, chunk): those with role 0 are indexed, those with role 1 search."""

    def pairs(t: dict[str, np.ndarray]) -> np.ndarray:
        base, ask = t["role"] == 0, t["role"] == 1
        out = []
        if base.any() and ask.any():
            ids, comp, n, vec = t["id"][base], t["comp"][base], t["n"][base], t["vec"][base]
            tree = CountTree(vec, n)
            for i, c, m, v in zip(t["id"][ask], t["comp"][ask], t["n"][ask], t["vec"][ask]):
                hit = tree.search(v, int(m), percent)
                hit = hit[comp[hit] != c]
                if len(hit):
                    out.append(np.stack([np.minimum(ids[hit], i), np.maximum(ids[hit], i)], 1))
        return np.concatenate(out) if out else np.empty((0, 2), np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, held = ("key", "block", "chunk", "role", "id", "comp", "n"), None
        found, count = [], 0
        for batch in _and_end(batches):
            if batch is not None and not batch.num_rows:
                continue
            if batch is not None:
                t = {x: batch.column(i).to_numpy(zero_copy_only=False) for i, x in enumerate(names)} | {"vec": unpack(batch.column(7).to_pylist())}
                held = t if held is None else {x: np.concatenate([held[x], t[x]]) for x in t}
            if held is None:
                break
            differ = np.zeros(len(held["key"]) - 1, bool)
            for x in names[:3]:
                differ |= held[x][1:] != held[x][:-1]
            cuts = np.r_[0, np.flatnonzero(differ) + 1, len(held["key"])]
            last = len(cuts) - (1 if batch is None else 2)
            for lo, hi in zip(cuts[:last], cuts[1 : last + 1]):
                got = pairs({x: v[lo:hi] for x, v in held.items()})
                found.append(got)
                count += len(got)
            held = {x: v[cuts[last] :] for x, v in held.items()}
            if count > 1_000_000 or batch is None:
                p = np.unique(np.concatenate(found), axis=0) if count else np.empty((0, 2), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(p[:, 0]), pa.array(p[:, 1])], ["a", "b"])
                found, count = [], 0

    return run


def _and_end(batches):
    yield from batches
    yield None


def _sets_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows (cluster, block, id, text): the sets, once a task for each place. Texts that another row of the same doc_id has are left out."""
    last, s, seen = None, np.empty(0, np.uint64), set()
    for batch in batches:
        places, sets = [], []
        # a text comes once for each of its places, one after the other
        for cluster, block, i, text in zip(*(batch.column(k).to_pylist() for k in range(4))):
            if text != last:
                last, s = text, shingle_set(text)
            if _digest(s) == i and (cluster, block, i) not in seen:
                if len(seen) > _CARRY:
                    seen.clear()
                seen.add((cluster, block, i))
                places.append((cluster, block, i))
                sets.append(s.view(np.int64))
        offsets = np.r_[0, np.cumsum([len(x) for x in sets])].astype(np.int32)
        flat = np.concatenate(sets) if sets else np.empty(0, np.int64)
        columns = [pa.array([p[k] for p in places], t) for k, t in enumerate((pa.int64(), pa.int32(), pa.int64()))]
        yield pa.RecordBatch.from_arrays([*columns, pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat, pa.int64()))], ["cluster", "block", "a", "elements"])


def _sets(ids: DataFrame, classes: DataFrame, docs: DataFrame) -> DataFrame:
    """cluster, block, a, elements of the classes ``ids`` (cluster, block, id): made from their representatives' texts where they are read, not written in between."""
    need = settle(ids.join(classes, "id").select("cluster", "block", "id", F.col("rep").alias("doc_id")), "need")
    few = need.count() <= BROADCAST_IDS // 2
    rows = docs.join(F.broadcast(need) if few else need, "doc_id").select("cluster", "block", "id", F.col("text").cast("binary"))
    return rows.mapInArrow(_sets_of, "cluster long, block int, a long, elements array<long>")


def _check_clusters(percent: int):
    """Rows sorted by (cluster, block, kind): sets first, then pairs. Links that join what no link of the block before has joined."""

    def links(sets: dict[int, np.ndarray], pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
        root = {i: i for i in sets}

        def find(i: int) -> int:
            while root[i] != i:
                root[i] = root[root[i]]
                i = root[i]
            return i

        out = []
        for a, b in pairs:
            ra, rb = find(a), find(b)
            if ra == rb:
                continue
            x, y = sets[a], sets[b]
            if min(len(x), len(y)) * 100 < percent * max(len(x), len(y)):
                continue
            both = np.sort(np.concatenate([x, y]))
            common = int((both[1:] == both[:-1]).sum())
            if common * 100 >= percent * (len(both) - common):
                root[ra] = rb
                out.append((a, b))
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, cluster, sets, pairs, out = ["a", "b"], None, {}, [], []
        for batch in batches:
            lists = batch.column(5)
            flat, at = lists.values.to_numpy(zero_copy_only=False), lists.offsets.to_numpy()
            for i, (c, block, kind, a, b) in enumerate(zip(*(batch.column(k).to_pylist() for k in range(5)))):
                if (c, block) != cluster:
                    out += links(sets, pairs)
                    cluster, sets, pairs = (c, block), {}, []
                if kind:
                    pairs.append((a, b))
                else:
                    sets[a] = flat[at[i] : at[i + 1]].copy()
            if out:
                yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names)
                out = []
        out += links(sets, pairs)
        yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names)

    return run


def _links_among(pairs: DataFrame, classes: DataFrame, docs: DataFrame, percent: int) -> DataFrame:
    """Links with the same components as all links among ``pairs`` (settled).

    Pairs are gathered by the components that they form themselves, and each set is sent once, to its
    cluster, as it is read from its representative's text. The sets of a large cluster are dealt into parts, and its pairs into blocks of two
    parts, so a task holds no more than two parts; a set goes to those blocks that have a pair of it.
    """
    groups = settle(components(pairs), "clusters")
    sizes = groups.join(classes.select(F.col("id").alias("node"), "n"), "node").groupBy("component").agg(F.count("*").alias("c"), F.sum("n").alias("n"))
    parts = F.greatest(F.ceil(F.col("c") * 2 / CLUSTER), F.ceil(F.col("n") * 2 / CLUSTER_ELEMENTS)).cast("int")
    large = settle(sizes.filter((F.col("c") > CLUSTER) | (F.col("n") > CLUSTER_ELEMENTS)).select(F.col("component").alias("cluster"), parts.alias("parts")), "large_clusters")
    few = groups.count() <= BROADCAST_IDS
    of, cut = ((F.broadcast(x) if few else x) for x in (groups.select(F.col("node").alias("a"), F.col("component").alias("cluster")), large))  # fewer clusters than ids
    part = lambda x: F.pmod(F.xxhash64(x, F.lit(11)), F.col("parts")).cast("int")
    block = F.least(part("a"), part("b")) * F.col("parts") + F.greatest(part("a"), part("b"))
    placed = settle(pairs.join(of, "a").join(cut, "cluster", "left").select("cluster", F.coalesce(block, F.lit(0)).alias("block"), "a", "b"), "placed")
    wanted = placed.select("cluster", "block", F.col("a").alias("id")).union(placed.select("cluster", "block", "b")).distinct()
    own = _sets(wanted, classes, docs)
    none = F.lit(None).cast("array<bigint>")
    zero = F.lit(0).cast("bigint")
    rows = own.select("cluster", "block", F.lit(0).alias("kind"), "a", zero.alias("b"), "elements").unionByName(placed.select("cluster", "block", F.lit(1).alias("kind"), "a", "b", none.alias("elements")))
    return rows.repartition("cluster", "block").sortWithinPartitions("cluster", "block", "kind").mapInArrow(_check_clusters(percent), "a long, b long")


def _between(pairs: DataFrame, comp: DataFrame, few: bool) -> DataFrame:
    """The pairs that lie in different components; ``few``: components are broadcast."""
    of = lambda end, name: (F.broadcast if few else lambda x: x)(comp.select(F.col("node").alias(end), F.col("component").alias(name)))
    both = pairs.join(of("a", "ca"), "a", "left").join(of("b", "cb"), "b", "left")
    return both.filter(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b")


def near_duplicates(docs: DataFrame, percent: int = 80) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id (least doc_id reachable by links of ``percent`` or more).

    Null and empty texts, and texts of white space only, have no shingles and stay alone. Repeated
    texts, and repeated rows of one doc_id, share a component. Extra columns are ignored. Rows
    whose doc_id is null are kept, each alone, with a null component_id. An empty table gives none.
    Equal sets are told by a 64-bit sum of their hashed shingles.
    """
    docs = bounded_batches(docs).select(F.col("doc_id").cast("long"), "text")
    known = docs.filter("doc_id is not null")
    described = settle(docs.select("doc_id", F.col("text").cast("binary")).mapInArrow(_describe, "doc_id long, n_shingles long, d0 long, vec binary, odd binary"), "described")
    usable = described.filter("n_shingles > 0 and doc_id is not null")
    classes = settle(usable.groupBy(F.col("d0").alias("id")).agg(F.min("doc_id").alias("rep"), F.min("n_shingles").alias("n"), F.first("vec").alias("vec"), F.first("odd").alias("odd")), "classes")
    keys = known.select(F.col("text").cast("binary")).mapInArrow(_emit_keys(percent), "key long, id long")
    dealt = keys.repartition("key").sortWithinPartitions("key")
    shared = settle(dealt.mapInArrow(_shared_keys, "key long, id long, pivot long"), "shared")

    # pairs with pivots
    stars = shared.filter("id <> pivot").select(F.least("id", "pivot").alias("a"), F.greatest("id", "pivot").alias("b")).distinct()
    likely = settle(_passing(stars, classes, percent), "likely")
    comp = settle(components(_links_among(likely, classes, known, percent)), "components")

    # buckets that still hold several components: search what is outside the largest
    few = comp.count() <= BROADCAST_IDS
    named = comp.select(F.col("node").alias("id"), "component")
    inside = shared.select("key", "id").join(F.broadcast(named) if few else named, "id", "left").select("key", "id", F.coalesce("component", "id").alias("comp"))
    opened = inside.repartition("key").sortWithinPartitions("key").mapInArrow(_open_buckets, "key long, id long, comp long, asks boolean, blocks long, chunks long")
    opened = settle(opened, "opened")
    both = opened.filter("blocks > 0").unionByName(_counted(opened.filter("blocks < 0")))
    open_rows = settle(both.join(classes.select("id", "n", "vec"), "id"), "open")
    base = open_rows.select("key", F.pmod(F.xxhash64("id"), "blocks").alias("block"), F.explode(F.expr("sequence(0, chunks - 1)")).alias("chunk"), F.lit(0).alias("role"), "id", "comp", "n", "vec")
    asks = open_rows.filter("asks").select("key", F.explode(F.expr("sequence(0, blocks - 1)")).alias("block"), F.pmod(F.xxhash64("id", F.lit(7)), "chunks").alias("chunk"), F.lit(1).alias("role"), "id", "comp", "n", "vec")
    work = base.union(asks).repartition("key", "block", "chunk").sortWithinPartitions("key", "block", "chunk")
    found = settle(work.mapInArrow(_search_blocks(percent), "a long, b long").distinct(), "searched")

    found = settle(_passing(_between(found, comp, few), classes, percent), "found")
    if found.take(1):
        # the components so far stand as links to their least member
        links = _links_among(found, classes, known, percent).union(comp.select(F.col("node").alias("a"), F.col("component").alias("b")))
        comp = settle(components(links), "components")

    # every copy of a class follows it; a component is named by the least of its documents
    of = classes.select("id", "rep").join(comp, F.col("id") == F.col("node"), "left").select("id", "rep", F.coalesce("component", "id").alias("group"))
    least = of.groupBy("group").agg(F.min("rep").alias("component"))
    labelled = of.join(least, "group").select(F.col("id").alias("d0"), "component")
    out = described.join(labelled, "d0", "left")
    grouped = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("component"))
    return out.select("doc_id", "n_shingles", F.coalesce(grouped, F.col("doc_id")).alias("component_id"))


def keep_one(docs: DataFrame, percent: int = 80) -> DataFrame:
    """``docs`` without those that have a near duplicate of smaller doc_id in their component; rows without doc_id stay."""
    more = settle(near_duplicates(docs, percent).filter("doc_id <> component_id").select("doc_id").distinct(), "repeats")
    few = more.count() <= BROADCAST_IDS
    return docs.join(F.broadcast(more) if few else more, "doc_id", "left_anti").select(*docs.columns)
