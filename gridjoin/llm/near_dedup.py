"""Near duplicates by an LSH forest, confirmed on full sets of word shingles.

1. Every text is sketched: its distinct shingles are dealt to 256 bins by their hash and each bin keeps its smallest. Texts
   with equal sets are one class; from here on only one representative of each class counts.
2. The forest has 16 trees. A tree orders the sketches by 16 of the bins (empty ones borrow from the next). A region of a
   tree is what shares a prefix; it starts at two bins and goes deeper only where it is crowded (over ``REGION`` members),
   so sparse regions stay shallow and lose next to nothing. Members that share a whole order and are still too many are
   chained in blocks which also hold the region's first member. The depths only serve to link what is alike at little cost:
   the members of crowded regions of two bins are kept for a third round.
3. Within a region sketches are compared. First round: a maximum spanning forest of the pairs that may be similar enough is
   confirmed, which gives components. Second round: every remaining pair that may be similar enough and still lies in two
   components is confirmed. A pair inside a component can change nothing, so groups of thousands of near copies need about
   as many confirmations as they have members. Third round: if a crowded region of two bins still has members of several
   components, its members meet again by their rarest shingles: two sets that are linked share one of the first
   n - ceil(threshold x n) + 1 shingles of each, in any one order of all shingles. Rare ones first (by counts of hash cells),
   so what a crowd has in common brings nobody together. Crowding loses nothing either, and costs no square.
4. Links (100 x intersection >= threshold x union on the full sets) give the components.

A sketch tells similarity s with deviation sqrt(s (1 - s) / bins used x share of the union that is in no bin); pairs are passed on
from 3.5 deviations (and a bin) below the threshold, if their sizes allow a link. Nothing is capped.

Defined cases: text null or without words: set of size 0, own component; fewer words than a shingle: the whole sequence is
the shingle; repeated rows (same id and text) share their component and stay together; null id: null component, kept; one
id with different texts: the component of one of them; an empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.components import components
from gridjoin.llm.storage import free_name, stored
from gridjoin.llm.textbatch import by_bytes, mix, runs, shingles

BINS, TREES, DEPTHS, REGION = 256, 16, (2, 3, 4, 6, 8, 12, 16), 512
DEVIATIONS = 3.5
PARTS = 4
BLOOM_BITS, CELLS = 1 << 23, 1 << 20


def _sketch(values: np.ndarray, n: np.ndarray) -> np.ndarray:
    """16-bit minima of the bins of each set (rows of ascending hashes); 0 is an empty bin."""
    owner = runs(n)
    key = owner * BINS + (values >> np.uint64(56)).astype(np.int64)
    first = np.ones(len(key), bool)
    first[1:] = key[1:] != key[:-1]
    out = np.zeros(len(n) * BINS, np.uint16)
    out[key[first]] = np.maximum(mix(values[first]) & np.uint64(0xFFFF), np.uint64(1)).astype(np.uint16)
    return out.reshape(len(n), BINS)


def _orders(sketch: np.ndarray) -> np.ndarray:
    """(rows, TREES, BINS / TREES): the trees' keys; an empty bin takes the next one's value, changed by the distance."""
    wide = np.concatenate([sketch, sketch], 1)
    at = np.where(wide > 0, np.arange(2 * BINS), 2 * BINS)
    nearest = np.minimum.accumulate(at[:, ::-1], 1)[:, ::-1][:, :BINS]
    nearest = np.minimum(nearest, 2 * BINS - 1)
    value = np.take_along_axis(wide, nearest, 1).astype(np.uint64)
    away = (nearest - np.arange(BINS)).astype(np.uint64)
    spread = (value + away * np.uint64(0x9E37)) & np.uint64(0xFFFF)
    shuffle = np.argsort(mix(np.arange(BINS, dtype=np.uint64)), kind="stable")
    return spread[:, shuffle].reshape(len(sketch), TREES, BINS // TREES)


def _region(keys: np.ndarray, trees: np.ndarray, depth: int) -> np.ndarray:
    """64-bit name of the prefix of ``depth`` bins of a tree."""
    out = mix(trees.astype(np.uint64) * np.uint64(131) + np.uint64(depth + 1))
    for k in range(depth):
        out = mix(out * np.uint64(0x9E3779B97F4A7C15) + keys[..., k] + np.uint64(1))
    return out.astype(np.int64)


def sketches(docs: DataFrame, size: int = 5) -> DataFrame:
    """(doc_id, n, hi, lo, sketch): set size, 128-bit name of the set, bins' minima."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in by_bytes(batches, limit=2 << 20):
            values, n = shingles(batch.column("text"), size)
            found, ends = _sketch(values, n), np.concatenate([[0], np.cumsum(n)])
            names = np.frombuffer(b"".join(xxhash.xxh3_128_digest(values[a:b].tobytes()) for a, b in zip(ends[:-1], ends[1:], strict=True)), "<i8").reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(names[:, 0]), pa.array(names[:, 1]), pa.array([r.tobytes() for r in found], pa.binary())], names=["doc_id", "n", "hi", "lo", "sketch"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n long, hi long, lo long, sketch binary")


def _matrix(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint16).reshape(len(column), BINS)


def forest_regions(reps: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """(rid, rep): members of the regions of all trees; regions with the same members are one. And (region, rep): members of
    the crowded regions of the first depth, if there are any."""

    def shallow(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in by_bytes([batch], "sketch", 1 << 20):
                trees = np.arange(TREES)
                region = _region(_orders(_matrix(part.column("sketch"))), trees[None, :], DEPTHS[0])
                ids = part.column("rep").to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, TREES)), pa.array(np.tile(trees, len(ids)).astype(np.int32)), pa.array(region.reshape(-1))], names=["rep", "tree", "region"])

    def deeper(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in by_bytes([batch], "sketch", 1 << 20):
                trees = part.column("tree").to_numpy()
                keys = _orders(_matrix(part.column("sketch")))[np.arange(len(trees)), trees]
                names = np.stack([_region(keys, trees, depth) for depth in DEPTHS[1:]], 1)
                listed = pa.ListArray.from_arrays(pa.array(np.arange(len(trees) + 1, dtype=np.int32) * names.shape[1]), pa.array(names.reshape(-1)))
                yield pa.RecordBatch.from_arrays([part.column("rep"), part.column("tree"), listed], names=["rep", "tree", "names"])

    schema = "rep long, tree int, region long"
    rows, done, wide = stored(reps.select("rep", "sketch").mapInArrow(shallow, schema), "forest"), [], None
    for depth in (*DEPTHS[1:], None):
        shared = stored(rows.groupBy("region").agg(F.count(F.lit(1)).alias("members")).where("members > 1"), "region-sizes")
        fit, crowded = shared.where(f"members <= {REGION}").select("region"), shared.where(f"members > {REGION}").select("region")
        if depth == DEPTHS[1]:  # at first most regions have one member; their rows stay where they are
            rows = stored(_among(rows, "region", shared.select(F.col("region").alias("id"))), "forest")
        done.append(rows.join(fit, "region").groupBy("region").agg(F.sort_array(F.collect_list("rep")).alias("reps")))
        if crowded.isEmpty():
            break
        left = rows.join(crowded, "region")
        if depth is None:
            done.append(_blocks(left))
            break
        if depth == DEPTHS[1]:
            # A sketch is joined once: it names the regions of all further depths.
            wide = stored(left.select("region", "rep"), "crowded-regions")
            left = stored(left.select("rep", "tree"), "crowded")
            near = _among(reps.select("rep", "sketch"), "rep", left.select(F.col("rep").alias("id")))
            left = left.join(near, "rep").mapInArrow(deeper, "rep long, tree int, names array<long>")
        rows = stored(left.select("rep", "tree", F.get("names", F.lit(0)).alias("region"), F.slice("names", 2, len(DEPTHS)).alias("names")), "forest")
    listed = done[0]
    for more in done[1:]:
        listed = listed.unionByName(more)
    named = listed.select(F.xxhash64("reps").alias("rid"), "reps").dropDuplicates(["rid"])
    return named.select("rid", F.explode("reps").alias("rep")), wide


def _blocks(crowded: DataFrame) -> DataFrame:
    """Regions that no bin divides: blocks by hash of the member, every block with the region's first member."""
    sized = crowded.groupBy("region").agg(F.min("rep").alias("hub"), F.count(F.lit(1)).alias("members"))
    dealt = crowded.join(sized, "region").withColumn("block", F.pmod(F.xxhash64("rep"), F.ceil(F.col("members") / (REGION // 2))))
    return dealt.groupBy("region", "block").agg(F.collect_set("rep").alias("own"), F.first("hub").alias("hub")).select("region", F.sort_array(F.array_union("own", F.array("hub"))).alias("reps"))


def _possible(equal: np.ndarray, used: np.ndarray, sizes: np.ndarray, other: np.ndarray, s: float) -> np.ndarray:
    """Whether ``equal`` of ``used`` bins allow a link of sets of these sizes. Linked sets differ little in size and have few shingles in
    all, which is exact. The used bins draw so many of all shingles without replacement: the more of them, the less an estimate strays."""
    both, used = sizes + other, np.maximum(used, 1)
    left = np.maximum(1 - used * (1 + s) / both, 0)
    sized = (np.minimum(sizes, other) + 1e-6 >= s * np.maximum(sizes, other)) & (used * (1 + s) <= both + 1e-6)
    return sized & (equal + 1 >= used * (s - DEVIATIONS * np.sqrt(s * (1 - s) / used * left)))


def _may_link(sig: np.ndarray, sizes: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (i < j) of rows whose sketches allow a link, with the estimates."""
    some = (sig > 0).astype(np.float32)
    m, s = len(sig), threshold / 100
    both = some @ some.T
    used = some.sum(1)[:, None] + some.sum(1)[None, :] - both
    equal = np.zeros((m, m), np.float32)
    for i in range(m - 1):
        equal[i, i + 1 :] = ((sig[i] == sig[i + 1 :]) & (sig[i] > 0)).sum(1)
    i, j = np.nonzero(np.triu(_possible(equal, used, sizes[:, None], sizes[None, :], s), 1))
    return i, j, equal[i, j] / np.maximum(used[i, j], 1)


def _cross_links(sig: np.ndarray, sizes: np.ndarray, comp: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of rows of different components whose sketches allow a link; what is within a component costs nothing."""
    some, s = (sig > 0).astype(np.float32), threshold / 100
    filled = some.sum(1)
    left, right = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for i in range(len(sig) - 1):
        j = i + 1 + np.flatnonzero(comp[i + 1 :] != comp[i])
        if len(j):
            used = filled[i] + filled[j] - some[j] @ some[i]
            equal = ((sig[j] == sig[i]) & (sig[i] > 0)).sum(1)
            j = j[_possible(equal, used, sizes[i], sizes[j], s)]
            left.append(np.full(len(j), i))
            right.append(j)
    return np.concatenate(left), np.concatenate(right)


def _spanning(m: int, i: np.ndarray, j: np.ndarray, estimate: np.ndarray) -> np.ndarray:
    """Which pairs make a maximum spanning forest."""
    root, keep = list(range(m)), []

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for k in np.argsort(-estimate, kind="stable"):
        a, b = find(int(i[k])), find(int(j[k]))
        if a != b:
            root[a] = b
            keep.append(k)
    return np.array(keep, np.int64)


def _with_sketches(members: DataFrame, reps: DataFrame) -> DataFrame:
    """``members`` (rid, rep, perhaps comp, which follows from rep) with ``sketch`` and ``rids``, all regions of the representative: a
    sketch is joined once for each representative, and not for each of its regions."""
    more = [F.first(c).alias(c) for c in members.columns if c not in ("rid", "rep")]
    # As many as trees, and some for blocks.
    listed = members.groupBy("rep").agg(F.collect_set("rid").alias("rids"), *more)
    return listed.join(reps.hint("merge"), "rep").withColumn("rid", F.explode("rids"))


def _pairs(members: DataFrame, threshold: int, spanning: bool) -> DataFrame:
    """Candidate pairs (rid, a, b) of the regions in ``members`` (rid, rep, n, sketch, comp, rids); of a pair that several regions tell,
    the one with the least name.

    Without ``rids`` only what is in two components is compared.
    """
    listed = "rids" in members.columns

    def judge(rid, rep, sig, sizes, comp, rids) -> tuple[np.ndarray, np.ndarray]:
        if not spanning and not listed:
            i, j = _cross_links(sig, sizes, comp, threshold)
            return rep[i], rep[j]
        i, j, estimate = _may_link(sig, sizes, threshold)
        if spanning:
            chosen = _spanning(len(rep), i, j, estimate)
        else:
            chosen = np.flatnonzero(comp[i] != comp[j])
            # A pair that meets in several regions is told by the one with the least name.
            chosen = np.array([k for k in chosen if min(rids[i[k]] & rids[j[k]]) == rid], np.int64)
        return rep[i[chosen]], rep[j[chosen]]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def flush() -> pa.RecordBatch:
            table = pa.Table.from_batches(held)
            rid, rep = table.column("rid").to_numpy(), table.column("rep").to_numpy()
            sig = _matrix(table.column("sketch").combine_chunks())
            sizes = table.column("n").to_numpy().astype(np.float64)
            comp = table.column("comp").to_numpy() if not spanning else rep
            rids = [frozenset(x) for x in table.column("rids").to_pylist()] if listed else None
            cut = np.concatenate([[0], np.flatnonzero(rid[1:] != rid[:-1]) + 1, [len(rid)]])
            parts = [(a, b) for a, b in zip(cut[:-1], cut[1:], strict=True) if spanning or len(np.unique(comp[a:b])) > 1]
            found = [judge(rid[a], rep[a:b], sig[a:b], sizes[a:b], comp[a:b], rids[a:b] if rids else None) for a, b in parts]
            left = np.concatenate([x for x, _ in found]) if found else np.zeros(0, np.int64)
            right = np.concatenate([y for _, y in found]) if found else np.zeros(0, np.int64)
            where = np.repeat(rid[[a for a, _ in parts]], [len(x) for x, _ in found]) if found else np.zeros(0, np.int64)
            return pa.RecordBatch.from_arrays([pa.array(where, pa.int64()), pa.array(np.minimum(left, right)), pa.array(np.maximum(left, right))], names=["rid", "a", "b"])

        # Rows come ordered by region, and a region has few hundred rows; the last of a batch waits for the next batch.
        for batch in batches:
            for part in by_bytes([batch], "sketch", 2 << 20):
                rid = part.column("rid").to_numpy()
                tail = int(np.flatnonzero(rid == rid[-1])[0])
                if tail:
                    held.append(part.slice(0, tail))
                    yield flush()
                    held = []
                    held.append(part.slice(tail))
                elif held and held[0].column("rid")[0] == part.column("rid")[0]:
                    held.append(part)
                else:
                    if held:
                        yield flush()
                    held = [part]
        if held:
            yield flush()

    found = members.repartition("rid").sortWithinPartitions("rid", "rep").mapInArrow(run, "rid long, a long, b long")
    return found.groupBy("a", "b").agg(F.min("rid").alias("rid")).select("rid", "a", "b")


def _cell(values: np.ndarray) -> np.ndarray:
    return (mix(values) & np.uint64(CELLS - 1)).astype(np.int64)


def shingle_cells(sets: DataFrame) -> np.ndarray:
    """How many of the ``sets`` (members) fall in each hash cell: a table of fixed size."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CELLS, np.int64)
        for batch in batches:
            for members in batch.column("members"):
                np.add.at(total, _cell(np.frombuffer(members.as_buffer(), np.uint64)), 1)
        live = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(live), pa.array(total[live])], names=["cell", "n"])

    found = sets.select("members").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toPandas()
    out = np.zeros(CELLS, np.int64)
    out[found["cell"].to_numpy()] = found["n"].to_numpy()
    return out


def rare_shingles(sets: DataFrame, cells: np.ndarray, threshold: int) -> DataFrame:
    """(region, rep, short): the first shingles of each set in the order of rarity, as many as a linked set must share one of. With a
    set at least as large fewer are enough (``short``): of a linked pair, the smaller one's short list meets the larger one's."""
    shared = sets.sparkSession.sparkContext.broadcast(cells.astype(np.uint32))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in by_bytes([batch], "members", 2 << 20):
                found, short = [], []
                for members in part.column("members"):
                    values = np.frombuffer(members.as_buffer(), np.uint64)
                    n = len(values)
                    first, few = n - -(-threshold * n // 100) + 1, n - -(-2 * threshold * n // (100 + threshold)) + 1
                    found.append(values[np.lexsort((values, shared.value[_cell(values)]))[:first]].astype(np.int64))
                    short.append(np.arange(len(found[-1])) < few)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found)), pa.array(np.repeat(part.column("rep").to_numpy(), [len(x) for x in found])), pa.array(np.concatenate(short))], names=["region", "rep", "short"])

    return sets.select("rep", "members").mapInArrow(run, "region long, rep long, short boolean")


def _crowded_pairs(wide: DataFrame, roots: DataFrame, reps: DataFrame, docs: DataFrame, threshold: int, size: int) -> DataFrame:
    """Candidate pairs (a, b) of different components among the members of the crowded regions ``wide`` (region, rep)."""
    comp = lambda df, *more: df.join(roots, F.col("rep") == F.col("node"), "left").select("region", "rep", F.coalesce("root", "rep").alias("comp"), *more)
    placed = comp(wide)
    mixed = placed.groupBy("region").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("region")
    ids = stored(placed.join(mixed, "region", "left_semi").select(F.col("rep").alias("id")).distinct(), "crowd")
    sets = stored(full_sets(docs, ids, size), "crowd-sets")
    met = stored(comp(rare_shingles(sets, shingle_cells(sets), threshold), "short"), "rare-shingles")
    own = F.when(F.col("short"), F.col("comp"))
    groups = met.groupBy("region").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min(own).alias("lo_short"), F.max(own).alias("hi_short"), F.count(F.lit(1)).alias("members"))
    shared = stored(groups.where("lo < hi and lo_short is not null").select("region", "lo_short", "hi_short", F.ceil(F.col("members") / REGION).alias("blocks")), "shared-shingles")
    # Where all short ones are of one component, its others have nobody to meet.
    dealt = met.join(shared, "region").where("short or lo_short < hi_short or comp <> lo_short").withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")))
    # A rare shingle that still brings many together is met block by block, each block with each.
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)))
    rid = F.when(F.col("blocks") == 1, F.col("region")).otherwise(F.xxhash64("region", F.least("block", "other"), F.greatest("block", "other")))
    return _pairs(_with_sketches(dealt.select(rid.alias("rid"), "rep", "comp"), reps).select("rid", "rep", "n", "sketch", "comp"), threshold, False)


def _bloom(ids: DataFrame) -> np.ndarray:
    """Bit array of the ids; a megabyte, however many they are."""
    bit = f"pmod(xxhash64(id), {BLOOM_BITS})"
    words = ids.groupBy(F.expr(f"cast({bit} div 32 as int)").alias("word")).agg(F.expr(f"bit_or(shiftleft(1L, cast({bit} % 32 as int)))").alias("bits")).toPandas()
    out = np.zeros(BLOOM_BITS // 32, np.uint32)
    out[words["word"].to_numpy()] = words["bits"].to_numpy().astype(np.uint32)
    return out


def _among(df: DataFrame, key: str, ids: DataFrame) -> DataFrame:
    """The rows of ``df`` whose ``key`` may be in ``ids`` (id), by a filter of a megabyte, so that the others are not moved."""
    shared = df.sparkSession.sparkContext.broadcast(_bloom(ids))
    names = df.columns

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        for batch in batches:
            place = batch.column("place").to_numpy()
            yield batch.filter(pa.array(((bits[place // 32] >> (place % 32).astype(np.uint32)) & 1).astype(bool))).select(names)

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in df.schema.fields)
    return df.withColumn("place", F.pmod(F.xxhash64(key), F.lit(BLOOM_BITS))).mapInArrow(run, schema)


def full_sets(docs: DataFrame, ids: DataFrame, size: int = 5) -> DataFrame:
    """(rep, members): the ascending shingle hashes of the documents in ``ids`` (id); other texts are passed over unread."""
    shared = docs.sparkSession.sparkContext.broadcast(_bloom(ids))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = shared.value
        for batch in batches:
            place = batch.column("place").to_numpy()
            batch = batch.filter(pa.array(((bits[place // 32] >> (place % 32).astype(np.uint32)) & 1).astype(bool)))
            for part in by_bytes([batch], limit=2 << 20):
                values, n = shingles(part.column("text"), size)
                ends = np.concatenate([[0], np.cumsum(n)])
                yield pa.RecordBatch.from_arrays([part.column("rep"), pa.array([values[a:b].tobytes() for a, b in zip(ends[:-1], ends[1:], strict=True)], pa.binary())], names=["rep", "members"])

    key = F.col("doc_id").cast("long")
    narrow = docs.where("doc_id is not null").select(key.alias("rep"), F.pmod(F.xxhash64(key), F.lit(BLOOM_BITS)).alias("place"), F.col("text").cast("string").alias("text"))
    return narrow.mapInArrow(run, "rep long, members binary").join(ids, F.col("rep") == F.col("id"), "left_semi").dropDuplicates(["rep"])


def confirmed(pairs: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """(a, b) of the pairs (rid, a, b) whose full sets meet the threshold.

    A task gets the sets that the pairs of one region's part need once, for all of them. A region has some hundred members and is
    dealt to ``PARTS`` x ``PARTS`` parts by hash of the two, so no key is large.
    """
    part = lambda c: F.pmod(F.xxhash64(c), F.lit(PARTS))
    keyed = pairs.select(F.xxhash64("rid", part("a"), part("b")).alias("key"), "a", "b")
    wanted = keyed.select("key", F.col("a").alias("rep")).unionByName(keyed.select("key", F.col("b").alias("rep"))).distinct()
    # Merge join at every size: no plan hangs on whether the pairs pass for small.
    sent = wanted.join(sets.hint("merge"), "rep").select("key", F.col("rep").alias("a"), F.lit(None).cast("long").alias("b"), "members")
    rows = sent.unionByName(keyed.select("key", "a", "b", F.lit(None).cast("binary").alias("members")))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, {}
        for batch in batches:
            found_a, found_b = [], []
            for k, a, b, members in zip(batch.column("key").to_pylist(), batch.column("a").to_pylist(), batch.column("b").to_pylist(), batch.column("members"), strict=True):
                if k != now:
                    now, held = k, {}
                if b is None:
                    held[a] = np.frombuffer(members.as_buffer(), np.uint64)
                    continue
                p, q = sorted((held[a], held[b]), key=len)
                if len(p) and 100 * len(p) >= threshold * len(q):
                    at = np.searchsorted(q, p)
                    common = int((q[np.minimum(at, len(q) - 1)] == p).sum())
                    if 100 * common >= threshold * (len(p) + len(q) - common):
                        found_a.append(a)
                        found_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(found_a, pa.int64()), pa.array(found_b, pa.int64())], names=["a", "b"])

    # Within a key the sets come first (their b is null).
    return rows.repartition("key").sortWithinPartitions("key", "b").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, threshold: int = 80, size: int = 5) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every row of ``docs`` (doc_id, text)."""
    found = stored(sketches(docs, size), "sketches")
    classes = stored(found.where("n > 0 and doc_id is not null").groupBy("n", "hi", "lo").agg(F.min("doc_id").alias("rep")), "classes")
    reps = stored(found.select("doc_id", F.col("n").alias("_n"), "sketch").join(classes.select("rep", "n"), (F.col("doc_id") == F.col("rep")) & (F.col("_n") == F.col("n"))).select("rep", "n", "sketch").dropDuplicates(["rep"]), "representatives")
    regions, wide = forest_regions(reps)
    regions, every = stored(regions, "regions"), reps
    reps = stored(_among(reps, "rep", regions.select(F.col("rep").alias("id"))), "region-representatives")
    first = stored(_pairs(_with_sketches(regions, reps).select("rid", "rep", "n", "sketch"), threshold, True), "pairs")
    ids = stored(first.select(F.col("a").alias("id")).unionByName(first.select(F.col("b").alias("id"))).distinct(), "pair-ids")
    # The first round's forests hold every representative that any estimate would link, so these sets serve both rounds.
    sets = stored(full_sets(docs, ids, size), "sets")
    links = stored(confirmed(first, sets, threshold), "confirmed")
    roots = components(links)
    near = regions.join(ids, F.col("rep") == F.col("id"), "left_semi")
    placed = near.join(roots, F.col("rep") == F.col("node"), "left").select("rid", "rep", F.coalesce("root", "rep").alias("comp"))
    mixed = placed.groupBy("rid").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("rid")
    open_rows = stored(placed.join(mixed, "rid"), "open-regions")
    rest = _pairs(_with_sketches(open_rows, reps).select("rid", "rep", "n", "sketch", "comp", "rids"), threshold, False)
    rest = stored(rest.join(first, ["a", "b"], "left_anti"), "pairs")
    if not rest.isEmpty():
        links = links.unionByName(stored(confirmed(rest, sets, threshold), "confirmed"))
        roots = components(links)
    if wide is not None:
        last = stored(_crowded_pairs(wide, roots, every, docs, threshold, size).join(first.unionByName(rest), ["a", "b"], "left_anti"), "pairs")
        if not last.isEmpty():
            ids = stored(last.select(F.col("a").alias("id")).unionByName(last.select(F.col("b").alias("id"))).distinct(), "pair-ids")
            links = links.unionByName(stored(confirmed(last, stored(full_sets(docs, ids, size), "sets"), threshold), "confirmed"))
            roots = components(links)
    known = found.select("doc_id", "n", "hi", "lo").join(classes, ["n", "hi", "lo"], "left").join(roots, F.col("rep") == F.col("node"), "left")
    component = F.coalesce("root", "rep", "doc_id")
    component = F.when(F.col("doc_id").isNotNull(), component)
    return known.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def drop_near_duplicates(docs: DataFrame, threshold: int = 80, size: int = 5) -> DataFrame:
    """The rows of ``docs`` that stay: the smallest id of each component, and rows without an id."""
    name = free_name(docs, "_gone")
    gone = near_duplicates(docs.select("doc_id", "text"), threshold, size).where("not kept").select(F.col("doc_id").alias(name)).distinct()
    return docs.join(gone, F.col("doc_id").cast("long") == F.col(name), "left_anti")


def op9_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), 85)
