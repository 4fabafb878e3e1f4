"""Exact n-gram Jaccard join by prefix trees.

Every text becomes its set of hashed word shingles. Sets are ordered by one global
order, in which shingles that many texts share come last (their counts are a table
of fixed size, gathered over all texts); two sets that are similar enough share a
shingle among the first few of both, the prefix. Within a block of texts that may
be similar, the sets are stored in a tree of runs of shingles.
A set walks the tree level by level: overlaps of shared runs are counted once, and
a branch is left as soon as what remains of the set and of the branch can't reach
the needed overlap.

Sets that prefix shingles connect, over others too, form a family; a family is a
block, or, if large, some blocks in which its parts meet in pairs. In a block only
links between parts that aren't connected yet are looked for, so no link between
different texts is lost, and groups of copies are never expanded to pairs. Prefixes
are taken twice as long as one common shingle needs: similar sets then share so
many of them that texts which only have a passage in common drop out by counting.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import BROADCAST_DECIDED, cut, lean, release, row_hash, slices, stage, table, unstage
from .components import connected_components

WIDTH, PERCENT = 4, 85
#: Slots of the table of shingle counts; shingles of the same slot count as one in the order.
COUNT_SLOTS, COUNT_CHUNK = 1 << 19, 1 << 13
#: Bytes of sets in one block; larger blocks are cut into parts that meet each other in pairs.
BLOCK_BYTES = 16 << 20
SLICE_BYTES = 2 << 20
#: Shingles in one node of the tree.
RUN = 32
TOKEN_BYTES = 6


class WordHashes(dict):
    """Word to 64-bit hash, remembered up to a bound."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def shingle_set(text: bytes, hashes: dict, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct 48-bit hashes of the shingles of ``width`` words; of all words together if there are fewer; empty without words."""
    words = text.lower().split()  # of bytes: A-Z, and white space of ASCII, only
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) < width:
        return np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=len(words)) >> 16], np.uint64)
    w = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    h = w[: len(w) - width + 1].copy()
    for k in range(1, width):
        h *= np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
        h += w[k : len(w) - width + 1 + k]
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return np.unique(h >> np.uint64(16))


def pack(tokens: np.ndarray) -> bytes:
    return tokens.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :TOKEN_BYTES].tobytes()


def unpack(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // TOKEN_BYTES, 8), np.uint8)
    out[:, :TOKEN_BYTES] = np.frombuffer(data, np.uint8).reshape(-1, TOKEN_BYTES)
    return out.view("<u8").reshape(-1).astype(np.uint64)


def prefix_length(n: int, percent: int = PERCENT) -> int:
    """How many first shingles of a set of n any similar set must share one of."""
    return n - (percent * n + 99) // 100 + 1


def extended_length(n: int, percent: int = PERCENT) -> int:
    """Length of the longer prefix, of which similar sets share at least needed_shared."""
    return min(n, 2 * prefix_length(n, percent) - 1)


def needed_shared(n: str, percent: int = PERCENT) -> str:
    """SQL: how many shingles of its longer prefix a set of n shares with any similar set's; that of the smallest set that can be similar, since it grows with size."""
    a = f"((({percent} * {n}) + 99) div 100)"
    p = f"({a} - (({percent} * {a}) + 99) div 100 + 1)"
    return f"greatest(1, least({p}, {a} - {p} + 1))"


def similar(common: np.ndarray, a: np.ndarray, b: int, percent: int = PERCENT) -> np.ndarray:
    return 100 * common >= percent * (a + b - common)


class PrefixTree:
    """Sets in a tree of runs of ascending shingles, one level per RUN shingles."""

    def __init__(self, sets: list[np.ndarray]):
        self.sizes = np.array([len(s) for s in sets], np.int64)
        self.levels: list[dict] = []
        owner = np.full(len(sets), -1, np.int64)
        left = np.arange(len(sets))
        depth = 0
        while len(left):
            known: dict[tuple[int, bytes], int] = {}
            parents: list[int] = []
            runs: list[np.ndarray] = []
            low: list[int] = []
            high: list[int] = []
            for i in left.tolist():
                run = sets[i][depth : depth + RUN]
                key, size = (int(owner[i]), run.tobytes()), int(self.sizes[i])
                at = known.get(key)
                if at is None:
                    at = known[key] = len(runs)
                    parents.append(key[0])
                    runs.append(run)
                    low.append(size)
                    high.append(size)
                else:
                    low[at], high[at] = min(low[at], size), max(high[at], size)
                owner[i] = at
            lens = np.array([len(r) for r in runs], np.int64)
            depth += RUN
            done = self.sizes[left] <= depth
            self.levels.append({
                "parent": np.array(parents, np.int64), "tokens": np.concatenate(runs), "lens": lens, "start": np.cumsum(lens) - lens, "end_token": np.array([r[-1] for r in runs], np.uint64),
                "low": np.array(low, np.int64), "high": np.array(high, np.int64), "sets": left[done], "at": owner[left[done]],
            })
            left = left[~done]

    def walk(self, probe: np.ndarray, percent: int = PERCENT) -> np.ndarray:
        """The stored sets that are similar to the probe."""
        found, size = [], len(probe)
        above = np.zeros(1, np.int64)
        open_ = np.ones(1, bool)
        depth = 0
        for level in self.levels:
            parent = level["parent"]
            go = np.flatnonzero(open_[parent] & (100 * level["high"] >= percent * size) & (percent * level["low"] <= 100 * size))
            if not len(go):
                break
            lens = level["lens"][go]
            ends = np.cumsum(lens)
            at = np.arange(ends[-1]) + np.repeat(level["start"][go] - (ends - lens), lens)
            tokens = level["tokens"][at]
            where = np.searchsorted(probe, tokens)
            hits = probe[np.minimum(where, size - 1)] == tokens
            common = above[parent[go]] + np.add.reduceat(hits, ends - lens, dtype=np.int64)
            rest = size - np.searchsorted(probe, level["end_token"][go], side="right")
            used = depth + lens
            # the size between the smallest and the largest below at which the bound is loosest
            best = np.clip(used + rest, level["low"][go], level["high"][go])
            bound = common + np.minimum(rest, best - used)
            alive = (100 + percent) * bound >= percent * (best + size)
            above, open_ = np.zeros(len(parent), np.int64), np.zeros(len(parent), bool)
            above[go], open_[go] = common, alive
            ok = open_[level["at"]]
            sets = level["sets"][ok]
            found.append(sets[similar(above[level["at"][ok]], self.sizes[sets], size, percent)])
            depth += RUN
        return np.concatenate(found) if found else np.zeros(0, np.int64)


def link_parts(sets: list[np.ndarray], parts: list[int], side: list[int] | None = None, percent: int = PERCENT) -> list[tuple[int, int]]:
    """Links (places i, j) that connect whatever parts of the block similar sets connect; at most one less than there are parts.

    With ``side``, only links between side 0 and side 1 need be found. A set is not
    walked if every set that it could link to has been walked or is in its part; so
    a block of copies takes one walk.
    """
    root = list(range(len(sets)))
    by_part: dict[int, int] = {}
    for i, p in enumerate(parts):
        root[i] = by_part.setdefault(p, i)

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    count: dict[int, int] = {}
    for i in range(len(sets)):
        count[find(i)] = count.get(find(i), 0) + 1
    if len(count) < 2:
        return []
    tree, links = PrefixTree(sets), []
    # members of the largest part go last: they need no walk once all others have had theirs
    order = [0, *sorted(range(1, len(sets)), key=lambda i: (count[find(i)], i))]
    todo = dict(count)
    for i in order:
        if len(todo) < 2 or (side is not None and side[i] == 1):
            if len(todo) < 2:
                break
            continue
        for j in tree.walk(sets[i], percent).tolist():
            a, b = find(i), find(j)
            if a != b:
                links.append((i, j))
                root[b] = a
                todo[a] = todo.get(a, 0) + todo.pop(b, 0)
        r = find(i)
        todo[r] -= 1
        if not todo[r]:
            del todo[r]
    return links


def shingle_sets(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH) -> DataFrame:
    """id, n, node (128-bit digest of the set, null if it is empty) and tokens for every row; no shuffle."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for whole in batches:
            for batch in slices(whole, "text", SLICE_BYTES):
                sets = [shingle_set(t or b"", hashes, width) for t in batch.column("text").cast(pa.binary()).to_pylist()]
                data = [pack(s) for s in sets]
                nodes = [xxhash.xxh3_128_digest(d) if d else None for d in data]
                yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(nodes, pa.binary()), pa.array(data, pa.binary())], ["id", "n", "node", "tokens"])
            del whole, batch  # before the next one is read

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(lean(work), f"id {kind}, n long, node binary, tokens binary")


def _slot(tokens: np.ndarray) -> np.ndarray:
    return (tokens & np.uint64(COUNT_SLOTS - 1)).astype(np.int64)


def slot_counts(sets: DataFrame) -> np.ndarray:
    """How often the shingles of each slot occur in all sets; each task sends its table in chunks, which are added up by chunk."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(COUNT_SLOTS, np.int64)
        for whole in batches:
            for batch in slices(whole, "tokens", SLICE_BYTES):
                for data in batch.column("tokens").to_pylist():
                    np.add.at(total, _slot(unpack(data or b"")), 1)
        chunks = total.astype(np.int32).reshape(-1, COUNT_CHUNK)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(chunks), dtype=np.int32)), pa.array([c.tobytes() for c in chunks], pa.binary())], ["chunk", "c"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, c in zip(batch.column("chunk").to_pylist(), batch.column("c").to_pylist(), strict=True):
                held[k] = held.get(k, 0) + np.frombuffer(c, np.int32).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([c.tobytes() for c in held.values()], pa.binary())], ["chunk", "c"])

    parts = max(2, int(sets.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = sets.select("tokens").mapInArrow(lean(count), "chunk int, c binary").repartition(min(parts, COUNT_SLOTS // COUNT_CHUNK), "chunk").mapInArrow(add, "chunk int, c binary").collect()
    out = np.zeros((COUNT_SLOTS // COUNT_CHUNK, COUNT_CHUNK), np.int64)
    for r in rows:
        out[r["chunk"]] += np.frombuffer(r["c"], np.int64)
    return out.reshape(-1)


def shared_prefixes(sets: DataFrame, counts: np.ndarray, percent: int = PERCENT) -> DataFrame:
    """(token, rid, n): the shingles of longer prefixes that a set of like size has there too; a token is also kept if its slot is much fuller than most.

    One exchange by token; a partition is sorted by token and set size and read as a
    stream. A row leaves it when the row before or after has its token and a size that
    a similar set can have: the next in size is the likeliest, so no other need be
    looked at. Tokens of very full slots go around the exchange, so that no shingle
    of a large group fills one task.
    """
    held = sets.sparkSession.sparkContext.broadcast(counts)
    hot = max(1000, int(8 * counts.mean()))

    def prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table_ = held.value
        for whole in batches:
            for batch in slices(whole, "tokens", SLICE_BYTES):
                tokens, rids, sizes, full = [], [], [], []
                for rid, n, data in zip(batch.column("rid").to_pylist(), batch.column("n").to_pylist(), batch.column("tokens").to_pylist(), strict=True):
                    t = unpack(data)
                    load = table_[_slot(t)]
                    first = np.lexsort((t, load))[: extended_length(n, percent)]
                    tokens.append(t[first])
                    full.append(load[first] > hot)
                    rids.append(np.full(len(first), rid, np.int64))
                    sizes.append(np.full(len(first), n, np.int64))
                cols = [np.concatenate(x) for x in (tokens, rids, sizes, full)]
                yield pa.RecordBatch.from_arrays([pa.array(cols[0].astype(np.int64)), *[pa.array(c) for c in cols[1:]]], ["token", "rid", "n", "hot"])

    def repeated(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: pa.RecordBatch | None = None  # the last row so far, and whether it has left already
        gone = True
        for batch in batches:
            if not batch.num_rows:
                continue
            joined = pa.Table.from_batches([b for b in (last, batch) if b is not None]).combine_chunks()
            t = joined.column("token").to_numpy()
            n = joined.column("n").to_numpy()
            same = (t[1:] == t[:-1]) & (percent * n[1:] <= 100 * n[:-1])
            keep = np.append(same, False) | np.insert(same, 0, False)
            if last is not None and gone:
                keep[0] = False
            last = batch.slice(batch.num_rows - 1)
            gone = bool(keep[-1]) or (len(t) == 1 and gone)
            yield from joined.filter(pa.array(keep)).to_batches()

    rows = sets.select("rid", "n", "tokens").mapInArrow(lean(prefixes), "token long, rid long, n long, hot boolean")
    kind = "token long, rid long, n long"
    parts = max(2, int(sets.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    cold = rows.where("not hot").select("token", "rid", "n").repartition(parts, "token").sortWithinPartitions("token", "n").mapInArrow(lean(repeated), kind)
    return cold.unionByName(rows.where("hot").select("token", "rid", "n"))


def _groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Runs of equal keys of a sorted stream."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        k = batch.column(key).to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero(k[1:] != k[:-1]) + 1).tolist(), batch.num_rows]
        if held and held[-1].column(key)[0] != batch.column(key)[0]:
            yield pa.Table.from_batches(held)
            held = []
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if a:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)


#: Slots that ids are folded to where a scan is pruned, and members of blocks up to which their table is broadcast.
ID_SLOTS, BROADCAST_MEMBERS = 1 << 20, 500_000


def _of_ids(sets: DataFrame, ids: DataFrame) -> DataFrame:
    """Sets whose rid is among ids, and beyond BROADCAST_MEMBERS ids also some others: those that share a slot with one."""
    if ids.limit(BROADCAST_MEMBERS + 1).count() <= BROADCAST_MEMBERS:
        return sets.join(F.broadcast(ids), "rid", "left_semi")
    slot = F.pmod(F.xxhash64("rid"), F.lit(ID_SLOTS)).cast("int")
    slots = ids.select(slot.alias("slot")).distinct()
    return sets.withColumn("slot", slot).join(F.broadcast(slots), "slot", "left_semi").drop("slot")


def walk_blocks(members: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Links (a, b) within blocks: members are (block, rid, part, side), side null where all members meet each other.

    Sets are read where they lie. A table of members below BROADCAST_MEMBERS comes to
    them; beyond that, sets whose id's slot has no member (a table of bounded size)
    are left out before the join. Only sets of members are exchanged, once, by block.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for group in _groups(batches, "block"):
            rids = group.column("rid").to_pylist()
            side = group.column("side").to_pylist()
            links = link_parts([unpack(d) for d in group.column("tokens").to_pylist()], group.column("part").to_pylist(), side if side and side[0] is not None else None, percent)
            if links:
                yield pa.RecordBatch.from_arrays([pa.array([rids[i] for i, _ in links], pa.int64()), pa.array([rids[j] for _, j in links], pa.int64())], ["a", "b"])

    parts = max(2, int(sets.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    few = members.limit(BROADCAST_MEMBERS + 1).count() <= BROADCAST_MEMBERS
    full = sets.select("rid", "tokens").join(F.broadcast(members), "rid") if few else members.join(_of_ids(sets, members.select("rid")).select("rid", "tokens"), "rid")
    return full.select("block", "rid", "part", "side", "tokens").repartition(parts * 2, "block").sortWithinPartitions("block", "rid").mapInArrow(lean(work), "a long, b long")


def by_size(rows: DataFrame, percent: int) -> DataFrame:
    """Tokens told apart by bands of set sizes: a set is in its band and the next, so sets of similar sizes, and few others, meet."""
    band = F.floor(F.log(F.col("n")) / F.lit(float(np.log(100 / percent))) + 1e-9)
    rows = rows.withColumn("band", F.explode(F.array(band, band + 1)))
    return rows.withColumn("token", F.xxhash64("token", "band"))


def _open_rows(rows: DataFrame, percent: int) -> DataFrame:
    """Rows (token, rid, n) of tokens that several sets have, of sets with enough of them in one band, without the commonest tokens of each set.

    Two similar sets share needed_shared() tokens at least; if either leaves out fewer
    than half of that number, whichever they are, one is left that both keep.
    """
    m = rows.groupBy("token").agg(F.count("*").alias("m")).where("m > 1")
    own = Window.partitionBy("rid", "band")
    out = rows.join(m, "token").withColumn("nth", F.row_number().over(own.orderBy(F.desc("m"), "token"))).withColumn("c", F.count("*").over(own))
    need = needed_shared("n", percent)
    return out.where(f"c >= {need} and nth > ({need} - 1) div 2").select("token", "rid", "n")


def _families(rows: DataFrame) -> DataFrame:
    """(rid, n, family, s): sets that tokens connect, directly or over others, and the size of their family. Similar sets are in one."""
    first = rows.groupBy("token").agg(F.min("rid").alias("a"), F.max("rid").alias("z")).where("a <> z").drop("z")
    links = rows.select("token", "rid").join(first, "token").select("a", F.col("rid").alias("b")).where("a <> b").distinct()
    comps = connected_components(links)
    release(rows.sparkSession)
    members = cut(rows.select("rid", "n").distinct().join(comps, F.col("rid") == F.col("node")).select("rid", "n", F.col("comp").alias("family")))
    sizes = cut(members.groupBy("family").agg(F.sum("n").alias("s")))
    return cut(members.join(sizes, "family"))


def _dealt(members: DataFrame, key: str) -> DataFrame:
    """(block, rid, part, side) from members (key, rid, s): a group above BLOCK_BYTES is dealt out by a hash of rid, and every two of its parts meet in a block."""
    rows = members.withColumn("g", F.greatest(F.lit(1), F.ceil(F.col("s") * TOKEN_BYTES / F.lit(BLOCK_BYTES))).cast("int"))
    rows = rows.withColumn("c", F.pmod(F.xxhash64("rid"), F.col("g")).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("g") - 1)))
    low, high = F.least("c", "o"), F.greatest("c", "o")
    return rows.select(F.xxhash64(key, low, high).alias("block"), "rid", F.col("rid").alias("part"), F.when(low != high, (F.col("c") == high).cast("int")).alias("side"))


#: Parts that a family may be dealt to; a larger one is walked by the blocks of its tokens instead.
FAMILY_PARTS = 16


def _members(rows: DataFrame) -> DataFrame:
    """Blocks in which all similar sets meet: families, and for very large families the sets of each token."""
    families = _families(rows)
    small = F.col("s") * TOKEN_BYTES <= FAMILY_PARTS * BLOCK_BYTES
    out = _dealt(families.where(small), "family")
    large = families.where(~small).select("rid")
    if large.isEmpty():
        return cut(out)
    rest = rows.join(large, "rid")
    seen = rest.groupBy("token").agg(F.count("*").alias("k"), F.sum("n").alias("s"), F.sum(F.xxhash64("rid").cast("decimal(38,0)")).alias("sig")).where("k > 1")
    blocks = seen.groupBy("k", "s", "sig").agg(F.min("token").alias("token"))  # one token for each list of sets
    return cut(out.unionByName(_dealt(rest.join(blocks, "token").select("token", "rid", "s"), "token")))


def jaccard_components(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """id_col, n_shingles and component_id for every row of df.

    Two texts link when 100 * |common| >= percent * |union| of their shingle sets; a
    component is what links reach, named by its smallest id (null ids come last; a
    component of null ids only is null). Texts without words, and null, have no
    shingles and are components of their own. Repeated rows stay and link to each
    other. Only id_col and text_col are read. Sets are compared by 48-bit hashes of
    shingles, so a pair's overlap is off by one with a chance of about 1e-9.
    """
    full = stage(shingle_sets(df, id_col, text_col, width).withColumn("rid", F.monotonically_increasing_id()), "sets")
    docs = stage(full.drop("tokens"), "docs")
    # equal sets are one node, kept by the row of the smallest rid
    nodes = cut(docs.where("node is not null").groupBy("node").agg(F.min("rid").alias("rid"), F.min("id").alias("id"), F.count("*").alias("copies")))
    again = cut(docs.where("node is not null").join(nodes.where("copies > 1").select("node", F.col("rid").alias("first")), "node").where("rid <> first").select("rid"))
    few = again.limit(BROADCAST_MEMBERS + 1).count() <= BROADCAST_MEMBERS
    sets = full.where("node is not null").join(F.broadcast(again) if few else again, "rid", "left_anti").select("rid", "n", "tokens")
    shared = stage(shared_prefixes(sets, slot_counts(sets), percent), "prefixes")
    release(df.sparkSession)
    rows = stage(_open_rows(by_size(shared, percent), percent), "open")
    unstage(shared)
    release(df.sparkSession)
    members = _members(rows)
    unstage(rows)
    release(df.sparkSession)
    links = stage(walk_blocks(members, sets, percent), "links")
    unstage(full)
    release(df.sparkSession)
    comps = connected_components(links)
    unstage(links)
    named = nodes.join(comps.withColumnRenamed("node", "rid"), "rid", "left").withColumn("comp", F.coalesce("comp", "rid"))
    named = cut(named.select("node", "comp", "id"))
    ids = cut(named.groupBy("comp").agg(F.min("id").alias("component_id")))
    by_node = cut(named.join(ids, "comp").select("node", "component_id"))
    out = docs.select("id", "n", "node").join(by_node, "node", "left")
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("node").isNull(), F.col("id")).otherwise(F.col("component_id")).alias("component_id"))


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """Rows of df, with all columns: of each group that links connect the one with the smallest id (null last).

    Rows go by their id and a hash of all columns, so rows that share an id with
    another text, or have none, are judged on their own; of rows that agree in every column
    one stays. Rows without words link with nothing and stay.
    """
    key = F.struct(F.col(id_col).isNull().alias("without"), F.col(id_col).alias("id"), F.col("__row").alias("row"))
    keyed = df.withColumn("__row", row_hash(df))
    groups = jaccard_components(keyed.select(key.alias("key"), F.col(text_col).alias("text")), "key", "text", width, percent)
    per_row = groups.groupBy("key").agg(F.first("component_id").alias("component_id"), F.count("*").alias("__rows"))
    stays = F.col("key") == F.col("component_id")
    odd = cut(per_row.where(~stays | (F.col("__rows") > 1)).select(F.col("key.row").alias("__odd"), F.col("key.id").alias("__id"), stays.alias("__stays")))
    few = odd.limit(BROADCAST_DECIDED + 1).count() <= BROADCAST_DECIDED
    same = (keyed["__row"] == odd["__odd"]) & keyed[id_col].eqNullSafe(odd["__id"])
    out = keyed.join(F.broadcast(odd) if few else odd, same, "left_anti")
    alike = odd.where("__stays")
    if not alike.isEmpty():
        out = out.unionByName(keyed.join(alike, same, "left_semi").dropDuplicates([id_col, "__row"]))
    return out.select(*[F.col(f"`{c}`") for c in df.columns])


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_shingles and component_id of all documents: 4-word shingles, links from 85 %; null and empty texts link with nothing."""
    return jaccard_components(table(spark, sf_dir, "documents"))


SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words
  FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 4 THEN [array_to_string(words, ' ')]
         ELSE list_transform(range(1, len(words) - 2), lambda i: array_to_string(words[i:i+3], ' ')) END) AS g
  FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), k AS (SELECT doc_id, md5(string_agg(g, '|' ORDER BY g)) AS k FROM s GROUP BY doc_id
), r AS (SELECT k, min(doc_id) AS rep FROM k GROUP BY k
), rs AS (SELECT s.doc_id, g, n.n FROM s JOIN n USING (doc_id) WHERE s.doc_id IN (SELECT rep FROM r)
), p AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM rs a JOIN rs b ON a.g = b.g AND a.doc_id < b.doc_id AND 100 * a.n >= 85 * b.n AND 100 * b.n >= 85 * a.n
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))
), e AS (SELECT a, b FROM p UNION SELECT b, a FROM p
), reach AS (SELECT rep AS a, rep AS b FROM r UNION SELECT reach.a, e.b FROM reach JOIN e ON reach.b = e.a
), c AS (SELECT a AS rep, min(b) AS component_id FROM reach GROUP BY a)
SELECT w.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, coalesce(c.component_id, w.doc_id) AS component_id
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN k USING (doc_id) LEFT JOIN r USING (k) LEFT JOIN c USING (rep)
"""
