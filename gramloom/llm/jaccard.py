"""Jaccard self-join of documents on word n-grams, by vertical partitioning.

The global order of n-grams is the order of their 64-bit hashes.  It is cut into fragments,
and so is every document's set.

* Candidates.  Two sets within the threshold differ in at most ``D`` n-grams.  With the order
  cut into more than ``D`` fragments, one fragment is the same in both.  ``D`` depends on the
  smaller size, so sizes form classes; a document takes part in its own class and in those of
  smaller partners.  Empty fragments prove nothing: the cut has some spare fragments, and a
  document with more empty ones than spare takes part in further cuts as well, by other hashes
  (a pair is lost in one cut only if both have too many empty fragments, and then both take
  part in the next).  In the last cut empty fragments count as equal.
  Fragments that hold nothing but common n-grams, such as those of license lines, would bring
  unrelated documents together; they count as empty ones.  Which n-grams are common is told by a
  table of counters of fixed size, filled from all documents.  Any choice keeps the join exact.
* Vertical counting.  The order is cut once more, at the same places for all sets, and each set
  that has a candidate is stored as its fragments.  Partial overlaps are counted in each fragment
  by itself, by different tasks, and summed per pair.
* Hubs first.  Every set is counted against the first set of each of its keys: pairs grow with
  sets, not with the square of a group.  Links found so make components.
* What is left.  Only keys whose sets are still in different components need more.  Their fragments
  meet in units of two blocks of sets, partial overlaps are summed there, and a unit returns no more
  links than join components, so no list of all pairs exists.

Equal sets are one node from the start, so groups of copies cost nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gramloom.llm import bytekit as bk
from gramloom.llm.frames import Forest, components, in_runs, settle, ship

CUTS = 4
BLOCK = 512
#: The global order is cut into 2 ** FRAGMENT_BITS fragments for counting.
FRAGMENT_BITS = 2
#: Tasks over which the sets around one hub are dealt, for each fragment.
SALTS = 8
#: N-grams of up to so many sets of a unit of work are counted by listing their pairs.
DENSE = 32
#: Counters of n-grams: 2 ** COUNTER_BITS; one is common from so many times the mean on, and COMMON_LEAST.
COUNTER_BITS = 22
COMMON_TIMES = 2
COMMON_LEAST = 20
_NO_ID = -(1 << 63)
_SEEN = 1_000_000


def sets_of(buf: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, n-gram hash), sorted and distinct, of the texts of one slice."""
    low = bk.LOWER[buf]
    start, end, row = bk.words(low, offsets)
    word = bk.span_hash(low, start, end)
    n_rows = len(offsets) - 1
    whole = row[width - 1 :] == row[: len(row) - width + 1] if len(row) >= width else np.zeros(0, bool)
    rows, grams = [row[: len(whole)][whole]], [bk.sequence_hash(word, width)[whole]]
    counts = np.bincount(row, minlength=n_rows)
    first = np.cumsum(counts) - counts
    for short in range(1, width):  # fewer words than the width: the whole sequence is the one n-gram
        of = np.flatnonzero(counts == short)
        if len(of):
            h = np.full(len(of), np.uint64(short), np.uint64)
            for k in range(short):
                h = bk.mix(h * np.uint64(0x9E3779B97F4A7C15) + word[first[of] + k])
            rows.append(of)
            grams.append(h)
    r, g = np.concatenate(rows), np.concatenate(grams)
    order = np.lexsort((g, r))
    r, g = r[order], g[order]
    keep = bk.group_starts(r, g)
    return r[keep], g[keep]


def set_ids(gram: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """A 64-bit name of each set, from its size and its members."""
    ends = np.cumsum(sizes)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(bk.mix(gram), dtype=np.uint64)])
    return bk.mix((sums[ends] - sums[ends - sizes]) * np.uint64(31) + sizes.astype(np.uint64))


def size_classes(percent: int, most: int) -> np.ndarray:
    """Least size of each class; a document's feasible smaller partners lie in two classes at most."""
    lows = [1]
    while lows[-1] <= most:
        lows.append(lows[-1] * 100 // percent + 1)
    return np.array(lows, dtype=np.int64)


def _cut_plan(percent: int, lows: np.ndarray, cls: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(fragments, spare fragments) of each class."""
    high = lows[cls + 1] - 1
    differ = high * (100 - percent) // percent
    spare = 1 + differ // 8
    return differ + 1 + spare, spare


def _count_grams(width: int):
    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << COUNTER_BITS, np.int32)
        for batch in batches:
            for _, _, buf, offsets in bk.slices(batch.column("text")):
                low = bk.LOWER[buf]
                start, end, row = bk.words(low, offsets)
                if len(row) >= width:
                    gram = bk.sequence_hash(bk.span_hash(low, start, end), width)[row[width - 1 :] == row[: len(row) - width + 1]]
                    total += np.bincount((gram >> np.uint64(64 - COUNTER_BITS)).astype(np.int64), minlength=len(total)).astype(np.int32)
        high = np.flatnonzero(total >= max(4, 2 * total.mean()))
        names = pa.schema([("slot", pa.int32()), ("n", pa.int64())])
        yield from batches_from((np.append(high, -1).astype(np.int32), np.append(total[high], total.sum(dtype=np.int64)).astype(np.int64)), names)

    return apply


def common_slots(texts: DataFrame, width: int) -> np.ndarray:
    """Packed bits of the counters that are common: a fixed number, whatever the input."""
    counted = texts.select("text").mapInArrow(_count_grams(width), "slot int, n long").groupBy("slot").agg(F.sum("n").alias("n"))
    total = counted.where("slot = -1").first()
    mean = (total["n"] if total else 0) / (1 << COUNTER_BITS)
    hot = np.zeros(1 << COUNTER_BITS, bool)
    hot[[r["slot"] for r in counted.where((F.col("slot") >= 0) & (F.col("n") >= max(COMMON_LEAST, COMMON_TIMES * mean))).select("slot").collect()]] = True
    return np.packbits(hot)


def fragment_keys(row: np.ndarray, gram: np.ndarray, sizes: np.ndarray, percent: int, hot: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(row, key) of the fragments by which documents of one slice find their candidates.

    ``hot`` tells of each counter whether its n-grams are common.
    """
    rare_of = np.ones(len(gram), np.int64) if hot is None else (~hot[(gram >> np.uint64(64 - COUNTER_BITS)).astype(np.int64)]).astype(np.int64)
    lows = size_classes(percent, int(sizes.max(initial=1)))
    own = np.searchsorted(lows, sizes, side="right") - 1
    least = np.searchsorted(lows, np.maximum(1, -(-sizes * percent // 100)), side="right") - 1
    weight = bk.mix(gram ^ np.uint64(0xA5A5A5A55A5A5A5A))
    rows_out, keys_out = [], []
    n_rows = len(sizes)
    for back in range(int((own - least).max(initial=0)) + 1):
        cls = own - back
        active = (cls >= least) & (sizes > 0)
        m, spare = _cut_plan(percent, lows, np.maximum(cls, 0))
        active &= m - spare > 1  # else only equal sets can link, and those are one node
        todo = active
        for cut in range(CUTS):
            if not todo.any():
                break
            pick = todo[row]
            r, g, w, rare = row[pick], gram[pick], weight[pick], rare_of[pick]
            if cut:
                g = bk.mix(g + np.uint64(cut * 0x632BE59BD9B4E019 & 0xFFFFFFFFFFFFFFFF))
                order = np.lexsort((g, r))
                r, g, w, rare = r[order], g[order], w[order], rare[order]
            part = ((g >> np.uint64(32)) * m[r].astype(np.uint64)) >> np.uint64(32)
            at = bk.group_starts(r, part)
            total = np.add.reduceat(w, at) if len(at) else w[:0]
            proves = (np.add.reduceat(rare, at) if len(at) else rare[:0]) > 0
            r, part = r[at], part[at]
            salt = bk.mix(part + (cls[r].astype(np.uint64) << np.uint64(40)) + np.uint64(cut << 36))
            key = bk.mix(total ^ salt)
            todo = todo & (m - np.bincount(r[proves], minlength=n_rows) > spare)
            if cut == CUTS - 1:  # what no cut can tell: common and equal empty fragments count
                proves |= todo[r]
                for i in np.flatnonzero(todo):
                    gone = np.setdiff1d(np.arange(m[i], dtype=np.uint64), part[r == i])
                    rows_out.append(np.full(len(gone), i))
                    keys_out.append(bk.mix(bk.mix(gone + (np.uint64(cls[i]) << np.uint64(40))) ^ np.uint64(0xE4)))
            rows_out.append(r[proves])
            keys_out.append(key[proves])
    if not rows_out:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return np.concatenate(rows_out), np.concatenate(keys_out)


def _signatures(id_col: str, text_col: str, width: int, percent: int, common):
    schema = pa.schema([("key", pa.int64()), ("set_id", pa.int64()), ("id", pa.int64())])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        hot = np.unpackbits(common.value).astype(bool)
        for batch in batches:
            ids = batch.column(id_col).fill_null(_NO_ID).to_numpy(zero_copy_only=False)
            for lo, hi, buf, offsets in bk.slices(batch.column(text_col)):
                row, gram = sets_of(buf, offsets, width)
                sizes = np.bincount(row, minlength=hi - lo)
                set_id = set_ids(gram, sizes)
                yield from batches_from((sizes, bk.signed(set_id), ids[lo:hi]), schema)
                if len(seen) > _SEEN:
                    seen.clear()
                fresh = np.zeros(hi - lo, bool)
                for i, s in enumerate(set_id.tolist()):
                    if s not in seen:
                        seen.add(s)
                        fresh[i] = True
                pick = fresh[row]
                r, key = fragment_keys(row[pick], gram[pick], np.where(fresh, sizes, 0), percent, hot)
                yield from batches_from((bk.signed(key), bk.signed(set_id)[r], None), schema)

    return apply


def batches_from(columns: tuple, schema: pa.Schema, rows: int = 65_536) -> Iterator[pa.RecordBatch]:
    n = len(columns[0])
    for at in range(0, n, rows):
        end = min(n, at + rows)
        yield pa.RecordBatch.from_arrays([pa.nulls(end - at, f.type) if c is None else pa.array(c[at:end], f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


def _scan_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows sorted by key and set: (set, first set of its key, key) of sets that share a key with
    others, the first itself left out; rows of documents pass."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("key", pa.int64()), ("id", pa.int64())])
    last_key = last_set = head = None
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        is_doc = np.asarray(batch.column("id").is_valid())
        key, sets = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("key", "set_id"))
        if is_doc.any():
            yield from batches_from((key[is_doc], sets[is_doc], None, batch.column("id").to_numpy(zero_copy_only=False)[is_doc].astype(np.int64)), schema)
            key, sets = key[~is_doc], sets[~is_doc]
            n = len(key)
            if not n:
                continue
        new = np.ones(n, bool)
        new[1:] = key[1:] != key[:-1]
        carried = last_key is not None and key[0] == last_key
        if carried:
            new[0] = False
        at = np.where(new, np.arange(n), -1)
        at = np.maximum.accumulate(at)
        center = np.where(at >= 0, sets[np.maximum(at, 0)], head if head is not None else 0)
        again = np.zeros(n, bool)
        again[1:] = ~new[1:] & (sets[1:] == sets[:-1])
        again[0] = carried and sets[0] == last_set
        link = (sets != center) & ~again
        last_key, last_set, head = key[-1], sets[-1], center[-1]
        if link.any():
            yield from batches_from((sets[link], center[link], key[link], None), schema)


def overlaps(flat: np.ndarray, owner: np.ndarray, n: int, wide: int = 1 << 22) -> np.ndarray:
    """Pairwise intersection sizes of n sets: partial counts of each fragment of the order, summed."""
    total = np.zeros((n, n), np.float32)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    at = bk.group_starts(flat)
    count = np.diff(np.append(at, len(flat)))
    each = np.repeat(count, count)
    # n-grams of few sets: their pairs, listed
    some = (each > 1) & (each <= DENSE)
    first = np.repeat(at, count)[some]
    size = each[some]
    for lo in range(0, len(first), wide // DENSE):
        f, c, o = first[lo : lo + wide // DENSE], size[lo : lo + wide // DENSE], owner[np.flatnonzero(some)[lo : lo + wide // DENSE]]
        other = np.repeat(f - (np.cumsum(c) - c), c) + np.arange(int(c.sum()))
        total += np.bincount(np.repeat(o, c) * n + owner[other], minlength=n * n).reshape(n, n)
    # n-grams of many: products of their incidence, a stretch of the order at a time
    shared = each > DENSE
    owner = owner[shared]
    many = count[count > DENSE]
    column = np.repeat(np.arange(len(many)), many)
    step = max(1, wide // n)
    for lo in range(0, len(many), step):
        a, b = np.searchsorted(column, [lo, lo + step])
        part = np.zeros((n, min(step, len(many) - lo)), np.float32)
        part[owner[a:b], column[a:b] - lo] = 1
        total += part @ part.T
    return total.astype(np.int32)


def _fragments(width: int):
    """(set_id, fragment, n, grams) of the wanted set of each text: its n-grams cut at fixed places of the
    global order, ascending in each fragment."""
    schema = pa.schema([("set_id", pa.int64()), ("fragment", pa.int32()), ("n", pa.int32()), ("grams", pa.list_(pa.int64()))])

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            wanted = batch.column("set_id").to_numpy()
            for lo, hi, buf, offsets in bk.slices(batch.column("text")):
                row, gram = sets_of(buf, offsets, width)
                sizes = np.bincount(row, minlength=hi - lo)
                # an id that names several texts brings texts of other sets along
                own = (bk.signed(set_ids(gram, sizes)) == wanted[lo:hi])[row]
                row, gram = row[own], gram[own]
                part = (gram >> np.uint64(64 - FRAGMENT_BITS)).astype(np.int32)
                at = bk.group_starts(row, part)
                edge = pa.array(np.append(at, len(row)).astype(np.int32))
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array(wanted[lo:hi][row[at]]), pa.array(part[at]), pa.array(sizes[row[at]].astype(np.int32)), pa.ListArray.from_arrays(edge, pa.array(bk.signed(gram)))], schema=schema)

    return apply


def _flat(batch: pa.RecordBatch | pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(n-grams of all rows, where each row's begin) of a column of lists."""
    lists = batch.column("grams")
    if isinstance(lists, pa.ChunkedArray):
        lists = lists.combine_chunks()
    edge = np.asarray(lists.offsets).astype(np.int64)
    return np.asarray(lists.values).view(np.uint64)[edge[0] : edge[-1]], edge - edge[0]


_PARTIAL = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("n_a", pa.int32()), ("n_b", pa.int32()), ("part", pa.int32())])
_PARTIAL_DDL = "a long, b long, n_a int, n_b int, part int"


def _with_hub(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Partial overlaps of one fragment: from rows sorted by (hub, fragment, salt, member), the hub's own
    first (member null), the overlap of each member's n-grams with the hub's."""
    hub_key, hub, hub_n = None, np.zeros(0, np.uint64), 0
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = [batch.column(c).to_numpy() for c in ("hub", "fragment", "salt")]
        is_hub = ~np.asarray(batch.column("member").is_valid())
        member = batch.column("member").fill_null(0).to_numpy()
        n = batch.column("n").to_numpy()
        flat, edge = _flat(batch)
        starts = np.append(bk.group_starts(*keys), batch.num_rows)
        shared = np.zeros(batch.num_rows, np.int32)
        hubs_n = np.zeros(batch.num_rows, np.int32)
        for lo, hi in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
            key = tuple(k[lo] for k in keys)
            if is_hub[lo]:
                hub_key, hub, hub_n = key, flat[edge[lo] : edge[lo + 1]].copy(), n[lo]
            elif key != hub_key:
                hub_key, hub, hub_n = key, np.zeros(0, np.uint64), 0
            if not len(hub):
                continue
            own = flat[edge[lo] : edge[hi]]
            at = np.searchsorted(hub, own)
            met = np.append(0, np.cumsum(hub[np.minimum(at, len(hub) - 1)] == own))
            shared[lo:hi] = met[edge[lo + 1 : hi + 1] - edge[lo]] - met[edge[lo:hi] - edge[lo]]
            hubs_n[lo:hi] = hub_n
        some = np.flatnonzero(~is_hub & (shared > 0))
        if len(some):
            yield from batches_from((member[some], keys[0][some], n[some], hubs_n[some], shared[some]), _PARTIAL)


def _in_blocks(percent: int):
    """Links between sets of two blocks that are not in one component yet: partial overlaps of the fragments,
    summed, and of the links found only as many as join components."""

    def work(table: pa.Table) -> Iterator[pa.RecordBatch]:
        table = table.combine_chunks()
        key = [table[c].to_numpy() for c in ("root", "p", "q")]
        name, comp, size = (table[c].to_numpy() for c in ("set_id", "component", "n"))
        unit = np.append(bk.group_starts(*key), len(name))
        flat, edge = _flat(table)
        count = np.diff(edge)
        left, right = [], []
        for lo, hi in zip(unit[:-1].tolist(), unit[1:].tolist(), strict=True):
            if (comp[lo:hi] == comp[lo]).all():
                continue
            first = bk.group_starts(name[lo:hi])
            m = len(first)
            of = np.repeat(np.arange(m), np.diff(np.append(first, hi - lo)))
            common = overlaps(flat[edge[lo] : edge[hi]], np.repeat(of, count[lo:hi]), m)
            n, c, ids = size[lo:hi][first].astype(np.int64), comp[lo:hi][first], name[lo:hi][first]
            link = (100 * common >= percent * (n[:, None] + n[None, :] - common)) & (c[:, None] != c[None, :])
            forest = Forest(m)
            place = np.unique(c, return_index=True, return_inverse=True)
            for i, j in enumerate(place[1][place[2]].tolist()):
                forest.join(i, j)
            for i, j in zip(*np.nonzero(np.triu(link, 1)), strict=True):
                if forest.join(i, j):
                    left.append(ids[i])
                    right.append(ids[j])
        if left:
            yield from batches_from((np.array(left), np.array(right)), pa.schema([("a", pa.int64()), ("b", pa.int64())]))

    return work


def _links(partial: DataFrame, percent: int) -> DataFrame:
    """(a, b) of the pairs whose partial overlaps add up to a link."""
    total = partial.groupBy("a", "b", "n_a", "n_b").agg(F.sum("part").alias("c"))
    return total.where(100 * F.col("c") >= percent * (F.col("n_a") + F.col("n_b") - F.col("c"))).select("a", "b")


def near_duplicates(docs: DataFrame, *, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_shingles, component_id) for each row of ``docs``.

    Two documents link when ``100 * intersection >= percent * union`` of their sets of distinct
    lower-cased word n-grams.  A document with fewer words than ``width`` has its whole sequence
    as its one n-gram; one without words (or null) has none and links with nothing.
    ``component_id`` is the least id reachable by links.  A row with a null id links only through
    rows of an equal set, and its component is null if there is none.  Repeated rows come back
    repeated.
    An empty table gives an empty result.  Only the two named columns are read, so further
    columns of any name do no harm.  ``percent`` must be 50 or more.
    """
    if not 50 <= percent <= 100:
        raise ValueError("percent must be from 50 to 100")
    spark = docs.sparkSession
    ship(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    common = spark.sparkContext.broadcast(common_slots(texts, width))
    signs = texts.mapInArrow(_signatures("id", "text", width, percent, common), "key long, set_id long, id long")
    scanned = settle(signs.repartition("key").sortWithinPartitions("key", "set_id").mapInArrow(_scan_keys, "a long, b long, key long, id long"))
    rows = scanned.where("id is not null").select(F.col("a").alias("n_shingles"), F.col("b").alias("set_id"), F.expr(f"nullif(id, {_NO_ID}L)").alias("id"))
    met = scanned.where("id is null").select("a", "b", "key")
    sets = rows.groupBy("set_id").agg(F.min("id").alias("first"), F.max("n_shingles").alias("n"))

    # the n-grams of every set that has a candidate, by fragment
    stars = met.select("a", "b").distinct()
    wanted = stars.select(F.explode(F.array("a", "b")).alias("set_id")).distinct().join(sets, "set_id")
    fragments = settle(texts.join(wanted, texts["id"] == wanted["first"]).select("set_id", "text").mapInArrow(_fragments(width), "set_id long, fragment int, n int, grams array<long>").dropDuplicates(["set_id", "fragment"]))

    # each set against the first of the sets that it shares a key with
    stars = stars.withColumn("salt", F.pmod(F.xxhash64("a"), F.lit(SALTS)).cast("int"))
    hubs = stars.select("b", "salt").distinct().join(fragments, F.col("b") == F.col("set_id")).select(F.col("b").alias("hub"), "fragment", "salt", F.lit(None).cast("long").alias("member"), "n", "grams")
    members = stars.join(fragments, F.col("a") == F.col("set_id")).select(F.col("b").alias("hub"), "fragment", "salt", F.col("a").alias("member"), "n", "grams")
    ordered = hubs.unionByName(members).repartition("hub", "fragment", "salt").sortWithinPartitions("hub", "fragment", "salt", "member")
    links = settle(_links(ordered.mapInArrow(_with_hub, _PARTIAL_DDL), percent))
    found = components(links)

    # what is left: sets that share a key and are in different components
    comp = found.select(F.col("node").alias("set_id"), F.col("root").alias("component"))

    def of(side: str) -> DataFrame:
        return comp.select(F.col("set_id").alias(side), F.col("component").alias(f"c_{side}"))

    joined = met.join(of("a"), "a", "left").join(of("b"), "b", "left").select("a", "b", "key", F.coalesce("c_a", "a").alias("c_a"), F.coalesce("c_b", "b").alias("c_b"))
    alive = joined.groupBy("key").agg(F.max(F.col("c_a") != F.col("c_b")).alias("open"), F.count("*").alias("n")).where("open and n > 1").select("key")
    open_rows = settle(joined.join(alive, "key", "left_semi").select("a", "b", "c_a", "c_b").distinct())
    groups = components(open_rows.select("a", "b"))
    nodes = open_rows.select(F.explode(F.array(F.struct(F.col("a").alias("set_id"), F.col("c_a").alias("component")), F.struct(F.col("b").alias("set_id"), F.col("c_b").alias("component")))).alias("x")).select("x.*").distinct()
    placed = groups.withColumnRenamed("node", "set_id").join(nodes, "set_id")
    blocks = placed.groupBy("root").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    placed = placed.join(blocks, "root").withColumn("own", F.pmod(F.xxhash64("set_id"), F.col("blocks")).cast("int"))
    units = placed.join(fragments, "set_id").select("root", "set_id", "component", "fragment", "n", "grams", "own", F.explode(F.expr("sequence(0, blocks - 1)")).alias("other")).select(
        "root", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), "fragment", "set_id", "component", "n", "grams"
    )
    more = in_runs(units, ["root", "p", "q"], ["set_id", "fragment"], _in_blocks(percent), "a long, b long")

    linked = components(links.unionByName(more))
    names = linked.withColumnRenamed("node", "set_id").join(sets, "set_id").groupBy("root").agg(F.min("first").alias("name"))
    named = linked.join(names, "root").select(F.col("node").alias("set_id"), "name")
    labels = sets.where("n > 0").join(named, "set_id", "left").select("set_id", F.coalesce("name", "first").alias("component"))
    return rows.join(labels, "set_id", "left").select(F.col("id").alias(id_col), "n_shingles", F.coalesce("component", "id").alias("component_id"))
