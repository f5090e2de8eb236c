"""Exact Jaccard self-join on word n-grams by a grouped prefix join, reported as components of links.

Two documents link when 100 |A and B| >= PERCENT |A or B| for their shingle sets. Sets are held as sorted
64-bit hashes. The steps, each a written table:

1. Profile: per document the set's size, a 128-bit key of the set, min-hash bands and the smallest
   ``reach(n)`` hashes (an extended prefix under the order of hash values). Documents with equal sets are
   one class from here on, represented by the smallest id.
2. Stars (``stars=False`` leaves them out; results are the same, only the cost of step 3 changes): in every
   min-hash bucket all members are verified against one member (a different one per band). This is linear in the
   bucket and joins most of any large family of near copies beforehand.
3. Grouped prefix join between different components, which loses no link. A linked pair shares at least
   ``shared(n)`` hashes of both extended prefixes, so a document with fewer hashes held elsewhere is out.
   Those left (few) get their whole sets: hashes held by one component only are dropped, then documents with
   fewer shared hashes than a link needs, repeatedly. What remains of a set is ordered by how many
   cross-component pairs a hash would make, rarest first, and only the first (held - needed + 1) are indexed.
   Documents of identical prefix and size are one group. For transport, the groups of a component and size class
   are dealt to blocks, a group always whole; blocks that share an index entry, have compatible sizes and pass the
   positional bound meet in a task. There pairs of groups are filtered by size, by a shared hash of their prefixes
   and by its places; the pairs left are expanded, and all pairs of members verified exactly
   (``grouped_links``). Pairs inside a component need no check: they can't change what is reachable.
4. Components of all verified links.

Hash order makes the prefix of every document known without counting anything; nothing is capped and no
hash is left out, so frequent shingles cost order, not results. Only needed sets are built again from their
texts for verification.

Edge cases: null or wordless texts have size 0 and are alone; a text of fewer words than the shingle is one
shingle; ids that repeat are one vertex holding all their texts (n_shingles is each row's own); a null id is
kept with a null component; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from formharvest.llm._io import if_small, in_ids, ship, stage, temporary
from formharvest.llm._text import mix64, shingle_sets, slices
from formharvest.llm.components import components

WIDTH, PERCENT = 5, 80
BANDS, ROWS = 8, 4
#: Index entries of one hash on each side of a cell; a hash with more is dealt to a grid of cells.
CELL = 4096

_U64 = np.uint64


def needed(n: int, percent: int) -> int:
    """Least overlap of a set of n with any set that it links to."""
    return -(-n * percent // 100)


def reach(n: int, percent: int) -> int:
    """Length of the extended prefix."""
    return min(n, n - needed(n, percent) + 1 + max(8, n // 10))


def shared(n: int, percent: int) -> int:
    """Hashes that the extended prefix shares with that of any linked set of its size."""
    return reach(n, percent) - (n - needed(n, percent) + 1) + 1


def least_shared(n: int, percent: int) -> int:
    """The same over all sizes that can link (``shared`` grows with the size)."""
    return shared(needed(n, percent), percent)


def least_shared_column(n: Column, percent: int) -> Column:
    """``least_shared`` in SQL."""
    up = lambda c: F.floor((c * percent + 99) / 100)
    m = up(n)
    prefix = m - up(m) + 1
    return F.least(m, prefix + F.greatest(F.lit(8), F.floor(m / 10))) - prefix + 1


def band_keys(own: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """Min-hash bands by one permutation: the smallest hash of each of bands x rows ranges, empty ones taking the next."""
    bins = bands * rows
    edges = (np.arange(bins, dtype=object) * ((1 << 64) // bins)).astype(_U64)
    at = np.searchsorted(own, edges)
    low = own[at % len(own)]
    step = edges[1]
    sign = mix64((low - edges) % step + (low // step))
    key = np.full(bands, 0x51ED270B, _U64)
    for j in range(rows):
        key = mix64(key * _U64(0x9E3779B97F4A7C15) + sign[j::rows])
    return key + np.arange(bands, dtype=_U64)


def profile(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, n, k1, k2 (key of the set), bands, tokens (extended prefix) of every row."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                sets = shingle_sets(part.column(1).to_pylist(), width)
                keys = np.asarray([(int(s.sum(dtype=_U64)), int(mix64(s ^ _U64(0xA5A5A5A5)).sum(dtype=_U64))) for s in sets], object).astype(_U64).reshape(-1, 2).view(np.int64)
                bands = [band_keys(s) if len(s) else np.empty(0, _U64) for s in sets]
                tokens = [s[: reach(len(s), percent)] for s in sets]
                lists = [pa.ListArray.from_arrays(np.cumsum([0] + [len(x) for x in xs]).astype(np.int32), pa.array(np.concatenate([*xs, np.empty(0, _U64)]).view(np.int64))) for xs in (bands, tokens)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys[:, 0]), pa.array(keys[:, 1]), *lists], ["doc_id", "n", "k1", "k2", "bands", "tokens"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n long, k1 long, k2 long, bands array<long>, tokens array<long>")


def sets_of(docs: DataFrame, ids: DataFrame, width: int) -> DataFrame:
    """(id, n, tokens) of the given documents: their whole sets, built again from their texts."""
    rows = in_ids(docs.select(F.col("doc_id").cast("long").alias("id"), "text"), ids, "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                sets = shingle_sets(part.column(1).to_pylist(), width)
                lists = pa.ListArray.from_arrays(np.cumsum([0] + [len(x) for x in sets]).astype(np.int32), pa.array(np.concatenate([*sets, np.empty(0, _U64)]).view(np.int64)))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) for x in sets], pa.int64()), lists], ["id", "n", "tokens"]).filter(pa.array([len(x) > 0 for x in sets], pa.bool_()))

    return rows.mapInArrow(run, "id long, n long, tokens array<long>")


def prefix_length(n: int, percent: int) -> int:
    """Two linked sets share a hash among the first so many of each (in one order for all)."""
    return n - needed(n, percent) + 1


def grouped_links(ids: np.ndarray, side: np.ndarray, sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Links between the documents of side 0 and those of side 1, by groups of identical prefixes and sizes.

    A group stands for all its members while pairs are filtered: sizes must fit, and an inverted index over the
    groups' prefixes gives the pairs that share a hash there, with a bound on the overlap from the first shared
    hash's places. The pairs left are expanded, and each pair of members is intersected whole.
    """
    groups: list[dict[bytes, int]] = [{}, {}]
    members: list[list[list[int]]] = [[], []]
    prefixes: list[list[np.ndarray]] = [[], []]
    sizes: list[list[int]] = [[], []]
    for i, own in enumerate(sets):
        s, n = int(side[i]), len(own)
        prefix = own[: prefix_length(n, percent)]
        g = groups[s].setdefault(n.to_bytes(8, "little") + prefix.tobytes(), len(members[s]))
        if g == len(members[s]):
            members[s].append([])
            prefixes[s].append(prefix)
            sizes[s].append(n)
        members[s][g].append(i)
    if not members[0] or not members[1]:
        return []
    lengths = np.asarray([len(p) for p in prefixes[1]])
    tokens, owner = np.concatenate(prefixes[1]), np.repeat(np.arange(len(lengths)), lengths)
    place = np.arange(len(tokens)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    order = np.argsort(tokens, kind="stable")
    tokens, owner, place = tokens[order], owner[order], place[order]
    n2 = np.asarray(sizes[1])
    found: list[tuple[int, int]] = []
    for g, prefix in enumerate(prefixes[0]):
        n = sizes[0][g]
        low, high = np.searchsorted(tokens, prefix, "left"), np.searchsorted(tokens, prefix, "right")
        count = high - low
        hit = np.repeat(low, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
        if not len(hit):
            continue
        other, mine, theirs = owner[hit], np.repeat(np.arange(len(prefix)), count), place[hit]
        other, first = np.unique(other, return_index=True)  # hits go by place in this prefix: the first shared hash
        room = np.minimum(n - mine[first], n2[other] - theirs[first])  # nothing before it is shared
        fits = (100 * n >= percent * n2[other]) & (100 * n2[other] >= percent * n) & (room * (100 + percent) >= percent * (n + n2[other]))
        right = [i for h in other[fits].tolist() for i in members[1][h]]
        if right:
            found += _intersect(ids, sets, members[0][g], np.asarray(right), percent)
    return found


def _intersect(ids: np.ndarray, sets: list[np.ndarray], left: list[int], right: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links between the members of a group and the members of the groups paired with it, by whole sets."""
    sizes = np.asarray([len(sets[i]) for i in right])
    universe, place = np.unique(np.concatenate([sets[i] for i in right]), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    mark = np.zeros(len(universe), np.int64)
    found: list[tuple[int, int]] = []
    for i in left:
        at = np.minimum(np.searchsorted(universe, sets[i]), len(universe) - 1)
        at = at[universe[at] == sets[i]]
        mark[at] = 1
        both = np.add.reduceat(mark[place], starts)
        mark[at] = 0
        good = (100 * both >= percent * (sizes + len(sets[i]) - both)) & (ids[right] != ids[i])
        found += [(min(x, int(ids[i])), max(x, int(ids[i]))) for x in ids[right][good].tolist()]
    return found


def verify(units: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) of the links between both sides of every unit.

    ``units``: (key, chunk, id, side). A unit is bounded: one block (side 0) and a chunk of its partners
    (side 1). Inside it ``grouped_links`` works on groups of identical prefixes and sizes.
    """

    def run(table: pa.Table) -> pa.Table:
        lists = table.column("tokens").combine_chunks()
        ends, values = lists.offsets.to_numpy(), lists.values.to_numpy().view(_U64)
        own = [values[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)]
        found = grouped_links(table.column("id").to_numpy(), table.column("side").to_numpy(), own, percent)
        return pa.table({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

    full = units.join(sets.select("id", "tokens"), "id").select("key", "chunk", "id", "side", "tokens")
    return full.groupBy("key", "chunk").applyInArrow(run, "a long, b long").distinct()


def sizes_fit(a: str, b: str, percent: int) -> Column:
    return (F.col(a) * 100 >= F.col(b) * percent) & (F.col(b) * 100 >= F.col(a) * percent)


def star_links(docs: DataFrame, singles: DataFrame, n_docs: int, width: int, percent: int) -> DataFrame:
    """Verified links of every bucket member with the bucket's chosen one (the least by a hash of id and band)."""
    members = stage(singles.select("doc_id", "n", F.posexplode("bands").alias("band", "key")), "bands", BANDS * n_docs)
    order = F.struct(F.xxhash64("doc_id", "band").alias("h"), "doc_id", "n")
    chosen = stage(members.groupBy("band", "key").agg(F.min(order).alias("p"), F.count(F.lit(1)).alias("c")).filter("c > 1").select("band", "key", F.col("p.doc_id").alias("pivot"), F.col("p.n").alias("m")), "pivots", BANDS * n_docs)
    pairs = members.join(chosen, ["band", "key"]).filter((F.col("doc_id") != F.col("pivot")) & sizes_fit("n", "m", percent))
    pairs = stage(pairs.select(F.col("pivot").alias("key"), "n", F.col("doc_id").alias("id")).distinct(), "star-pairs", n_docs)
    counts = stage(pairs.groupBy("key").agg(F.count(F.lit(1)).alias("partners"), F.max("n").alias("most")), "star-sizes", n_docs)
    parts = F.ceil(F.col("partners") / chunk_docs(F.col("most")))
    right = pairs.select("key", "id").join(counts.select("key", parts.alias("parts")), "key").select("key", F.pmod(F.xxhash64("id"), "parts").alias("chunk"), "id", F.lit(1).alias("side"))
    left = counts.select("key", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)).alias("chunk")).select("key", "chunk", F.col("key").alias("id"), F.lit(0).alias("side"))
    units = stage(left.unionByName(right), "star-units", n_docs)
    return verify(units, stage(sets_of(docs, units.select("id"), width), "star-sets"), percent)


def chunk_docs(n: Column) -> Column:
    """Documents of about n shingles that a unit may hold on one side."""
    return F.greatest(F.lit(1), F.least(F.lit(256), F.floor(F.lit(1 << 17) / F.greatest(n, F.lit(1)))))


def between_components(held: DataFrame, rows: int) -> DataFrame:
    """Rows (t, doc, n, comp) whose hash is held by more than one component."""
    several = stage(held.groupBy("t").agg(F.min("comp").alias("x"), F.max("comp").alias("y")).filter("x < y").select("t"), "several", rows)
    return held.join(several, "t")


def enough_shared(held: DataFrame, least: Column, rows: int) -> DataFrame:
    """Rows of the documents that hold at least ``least`` (of n) shared hashes; ``held`` is their number."""
    alive = stage(held.groupBy("doc", "n").agg(F.count(F.lit(1)).alias("held")).filter(F.col("held") >= least).select("doc", "held"), "alive", rows)
    return held.drop("held").join(if_small(alive, rows), "doc")


def needed_column(n: Column, percent: int) -> Column:
    """``needed`` in SQL."""
    return F.floor((n * percent + 99) / 100)


def candidates(singles: DataFrame, percent: int) -> DataFrame:
    """(id): the documents whose extended prefix shares enough hashes with those of others to have any link."""
    tokens = singles.select(F.col("doc_id").alias("doc"), "n", F.explode("tokens").alias("t"))
    common = stage(tokens.groupBy("t").agg(F.min("doc").alias("x"), F.max("doc").alias("y")).filter("x < y").select("t"), "common")
    held = tokens.join(common, "t").groupBy("doc", "n").agg(F.count(F.lit(1)).alias("held"))
    return held.filter(F.col("held") >= least_shared_column(F.col("n"), percent)).select(F.col("doc").alias("id"))


def crossing(entries: DataFrame, rows: int, cell: int = CELL) -> tuple[DataFrame, DataFrame]:
    """Both sides of the meeting of all entries of a hash, for a join on (t, row, column).

    A hash of many entries is dealt to a grid: an entry of the left side stands in all cells of one row, one of the
    right side (names end in 2) in all cells of one column. Every two entries meet in just one cell, and no cell holds
    much more than ``cell`` entries of a side, however frequent the hash is.
    """
    crowded = entries.groupBy("t").agg(F.count(F.lit(1)).alias("c")).filter(F.col("c") > cell).select("t", F.ceil(F.col("c") / cell).alias("parts"))
    crowded = stage(crowded, "crowded", rows)
    dealt = entries.join(if_small(crowded, rows // cell), "t", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    own, every = F.pmod(F.xxhash64("g"), "parts"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1))
    names = ("g", "comp", "least", "most", "rest")
    left = dealt.select("t", own.alias("row"), every.alias("column"), *names)
    return left, dealt.select("t", every.alias("row"), own.alias("column"), *[F.col(c).alias(c + "2") for c in names])


def block_pairs(sets: DataFrame, roots: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """(g, doc, n) membership of blocks and the pairs (g, g2) of blocks that may hold a link between components."""
    comps = sets.select(F.col("id"), "n").join(roots, "id", "left").select(F.col("id").alias("doc"), "n", F.coalesce("root", "id").alias("comp"))
    docs, rows = (int(x or 0) for x in sets.agg(F.count(F.lit(1)), F.sum("n")).collect()[0])
    comps = stage(comps, "comps", docs)
    held = sets.select(F.col("id").alias("doc"), F.explode("tokens").alias("t")).join(if_small(comps, docs), "doc")
    for _ in range(2):
        held = stage(enough_shared(between_components(held, rows), needed_column(F.col("n"), percent), docs), "held", rows)
    rows = held.count()
    per_comp = held.groupBy("t", "comp").agg(F.count(F.lit(1)).alias("k"))
    cross = stage(per_comp.groupBy("t").agg((F.sum("k") * F.sum("k") - F.sum(F.col("k") * F.col("k"))).alias("cross")), "cross", rows)
    ranked = held.join(cross, "t").withColumn("rank", F.row_number().over(Window.partitionBy("doc").orderBy("cross", "t")))
    indexed = ranked.filter(F.col("rank") <= F.col("held") - needed_column(F.col("n"), percent) + 1).withColumn("rest", F.col("held") - F.col("rank") + 1)
    indexed = stage(indexed.select("doc", "n", "comp", "t", "rest"), "indexed", rows)
    prefixes = stage(indexed.groupBy("doc", "n", "comp").agg(F.sort_array(F.collect_list("t")).alias("prefix")).select("doc", "n", "comp", F.xxhash64("prefix", "n").alias("same"), F.floor(F.log2("n")).alias("class")), "prefixes", docs)
    sizes = stage(prefixes.groupBy("comp", "class").agg(F.ceil(F.count(F.lit(1)) / F.least(F.lit(128), chunk_docs(F.max("n")))).alias("blocks")), "block-counts", docs)
    placed = stage(prefixes.join(sizes, ["comp", "class"]).select("doc", "n", "comp", "class", F.pmod("same", "blocks").alias("block")), "placed", docs)
    named = stage(placed.groupBy("comp", "class", "block").agg(F.min("doc").alias("g"), F.min("n").alias("least"), F.max("n").alias("most")), "blocks", docs)
    members = stage(placed.join(named, ["comp", "class", "block"]).select("g", "doc", "n", "least", "most"), "members", docs)
    entries = stage(indexed.select("doc", "comp", "t", "rest").join(if_small(members.select("doc", "g", "least", "most"), docs), "doc").groupBy("t", "g", "comp", "least", "most").agg(F.max("rest").alias("rest")), "entries", rows)
    left, right = crossing(entries, rows)
    fits = (F.col("most") * 100 >= F.col("least2") * percent) & (F.col("most2") * 100 >= F.col("least") * percent)
    room = F.least("rest", "rest2") * (100 + percent) >= percent * (F.col("least") + F.col("least2"))  # positional bound on the overlap
    paired = left.join(right, ["t", "row", "column"]).filter((F.col("g") < F.col("g2")) & (F.col("comp") != F.col("comp2")) & fits & room).select("g", "g2").distinct()
    return members.select("g", "doc", "n"), stage(paired, "block-pairs")


def block_units(members: DataFrame, paired: DataFrame) -> DataFrame:
    """Units for ``verify``: the larger block of a pair is the key, its partners are dealt to bounded chunks."""
    docs, pairs = members.count(), paired.count()
    sizes = stage(members.groupBy("g").agg(F.count(F.lit(1)).alias("m"), F.max("n").alias("most")), "block-sizes", docs)
    both = paired.join(sizes.select("g", "m", "most"), "g").join(sizes.select(F.col("g").alias("g2"), F.col("m").alias("m2"), F.col("most").alias("most2")), "g2")
    larger = F.col("m") >= F.col("m2")
    pick = lambda x, y: F.when(larger, F.col(x)).otherwise(F.col(y))
    keyed = stage(both.select(pick("g", "g2").alias("key"), pick("g2", "g").alias("partner"), pick("m2", "m").alias("count"), pick("most2", "most").alias("most")), "keyed", pairs)
    chunks = stage(keyed.groupBy("key").agg(F.ceil(F.sum("count") / chunk_docs(F.max("most"))).alias("parts")), "chunks", pairs)
    dealt = stage(keyed.join(chunks, "key").select("key", F.pmod(F.xxhash64("partner"), "parts").alias("chunk"), "partner"), "dealt", pairs)
    left = dealt.select("key", "chunk").distinct().join(members.select(F.col("g").alias("key"), "doc"), "key").select("key", "chunk", F.col("doc").alias("id"), F.lit(0).alias("side"))
    right = dealt.join(members.select(F.col("g").alias("partner"), "doc"), "partner").select("key", "chunk", F.col("doc").alias("id"), F.lit(1).alias("side"))
    return stage(left.unionByName(right), "units")


def near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT, stars: bool = True) -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    profiles = stage(profile(docs, width, percent), "profiles")
    real = profiles.filter("n > 0 AND doc_id IS NOT NULL")
    classes = stage(real.groupBy("n", "k1", "k2").agg(F.min("doc_id").alias("rep")), "classes")
    # one document of each class goes on; an id that stands for several texts ties their classes together
    copies = stage(real.select("doc_id", "n", "k1", "k2").join(classes, ["n", "k1", "k2"]).filter("doc_id != rep").select("doc_id", "rep"), "copies")
    tied = classes.select(F.col("rep").alias("doc_id")).join(copies, "doc_id").select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    shared_ids = copies.groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).filter("a < b").select("a", "b")
    purely = copies.select("doc_id").join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_anti")
    singles = in_ids(real.select("doc_id", "n", "bands", "tokens"), purely, "doc_id", "left_anti")
    spark = docs.sparkSession
    with temporary(spark) as keep:
        found = star_links(docs, singles, classes.count(), width, percent) if stars else docs.sparkSession.createDataFrame([], "a long, b long")
        near = keep(found, "star-links")
    with temporary(spark) as keep:
        able = stage(candidates(singles, percent), "able")
        sets = stage(sets_of(docs, able, width), "able-sets")
        members, paired = block_pairs(sets, components(near), percent)
        far = keep(verify(block_units(members, paired), sets, percent), "block-links")
    with temporary(spark) as keep:
        roots = keep(components(near.union(far).union(tied).union(shared_ids)), "roots")
    by_class = stage(classes.join(roots.withColumnRenamed("id", "rep"), "rep", "left").select("n", "k1", "k2", F.coalesce("root", "rep").alias("component_id")), "class-roots")
    everything = profiles.select("doc_id", "n", "k1", "k2").join(by_class, ["n", "k1", "k2"], "left")
    return everything.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id"))).alias("component_id"))


def keep_one(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """The pipeline's stage: one row of every group of near duplicates stays - that of the smallest id - with all columns.

    Rows with a null id stay. Of rows that share an id, one stays.
    """
    found = stage(near_duplicates(docs, width, percent), "near")
    kept = in_ids(docs, found.filter("doc_id != component_id").select("doc_id"), "doc_id", "left_anti")
    again = stage(found.filter("doc_id = component_id").groupBy("doc_id").count().filter("count > 1").select("doc_id"), "repeated-ids")
    if again.isEmpty():
        return kept
    return in_ids(kept, again, "doc_id", "left_anti").unionByName(in_ids(kept, again, "doc_id").dropDuplicates(["doc_id"]))
