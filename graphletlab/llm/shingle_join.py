"""N-gram Jaccard join: documents whose sets of word n-grams are alike, and the components that they form.

Sets are compared exactly; what leads there only leaves out pairs that can't qualify:
1. Equal sets become one class, named by a hash of its digest (under a seed that gives no two classes one name).
2. Two sets that qualify share one of their rarest members, as many as a set can lack and still qualify, under
   any one order of all members. The order here is by a sketch of document frequencies over all documents, then by hash. (By the
   frequencies of a member's words instead, three times as many rows met in tiles.)
3. Classes that share such a member are first compared in stars: each with two members of its group that
   a random order picks. Most of a family of near copies is linked by these, with no more pairs than rows.
4. Groups in which more than one component is left are cut into tiles: by bands of set size, so that a set meets only its
   own and the next band, and by salt, so that no tile is large. In a tile, parity bitmaps of the sets (as long as
   the band calls for) are compared: the bits that differ bound the difference of two sets from below, and so
   their overlap from above. Rows that no bitmap admits beside another leave; of tiles with the same rows left, one stays.
   There the sorted arrays are compared, and a forest of the links leaves: fewer rows than the tile has.

Bitmaps also sieve the pairs of stars. A class's sorted array is made where its text is scanned, and goes from there to the stars and tiles that ask for it.
Where many lists meet they are dealt by salt, and by members rather than rows, so that a task holds no more than a set number.

Words: A-Z lower-cased, runs of other than ASCII white space. A text with fewer words than n is one run; null or without
words: an empty set, linked with nothing. Null ids: counted, but in no class (component_id null). Repeated rows
are copies. Rows that share an id but not a text are documents of their own, each with its own links. Extra columns don't matter.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, as_bytes, emit_rows, slices, struct_of, whole_runs
from graphletlab.llm.hashing import WordHashes, halves, mixed, runs
from graphletlab.operators.components import connected_components
from graphletlab.session import ship_package, shuffle_partitions, write_scratch

#: Cells of the frequency sketch; cells of it that travel as one row.
SKETCH_BITS, CHUNK_BITS = 20, 14
#: Rows and members of a tile's side, about; rows that are broadcast at most (some 40 bytes each) to fetch texts.
TILE_ROWS, TILE_MEMBERS, BROADCAST_IDS = 1024, 1 << 20, 500_000
SETS = {"kind": "int", "doc_id": "bigint", "n": "bigint", "h1": "bigint", "h2": "bigint", "payload": "binary"}
_SET, _SKETCH = 0, 1


def words_of(data: bytes, hashes: WordHashes) -> np.ndarray:
    """Hashes of a text's words, in their order."""
    return hashes(data.lower().split())


def shingle_set(words: np.ndarray, n: int) -> np.ndarray:
    """Sorted distinct hashes of the n-grams of words."""
    return np.unique(runs(words, min(n, len(words)))) if len(words) else np.zeros(0, np.uint64)


def rarest_first(members: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """A set's members by their cells' class of frequency, then by hash."""
    return members[np.argsort(classes[(members & np.uint64(len(classes) - 1)).astype(np.int64)], kind="stable")]


def parity_bitmap(members: np.ndarray) -> bytes:
    """Bit b: the parity of members with hash b. A power of two of bits, from 64 on, two to four for each member: then few
    differences fall on the same bit, and pairs just short of the threshold are told from those above it."""
    bits = 64
    while bits < 2 * len(members):
        bits *= 2
    odd = np.bincount((mixed(members) % np.uint64(bits)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def fold(bitmap: np.ndarray, words: int) -> np.ndarray:
    """Bitmaps (rows of 64-bit words) brought to fewer words; parity stays parity."""
    while bitmap.shape[1] > words:
        half = bitmap.shape[1] // 2
        bitmap = bitmap[:, :half] ^ bitmap[:, half:]
    return bitmap


def may_qualify(n1, n2, differing, percent: int):
    """Whether sets of sizes n1 and n2 can qualify if at least `differing` members lie in one of them only.

    With d of these the overlap is at most (n1 + n2 - d) / 2, the union at least (n1 + n2 + d) / 2.
    """
    return 100 * (n1 + n2 - differing) >= percent * (n1 + n2 + differing)


def describe(df: DataFrame, n: int, doc_id: str, text: str) -> DataFrame:
    """Rows of kind 0: each document's set size, 128-bit digest and bitmap; rows of kind 1: chunks of each task's frequency sketch."""
    ship_package(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, sketch, any_row = WordHashes(), np.zeros(1 << SKETCH_BITS, np.int32), False
        mask = np.uint64((1 << SKETCH_BITS) - 1)
        for batch in batches:
            for part in slices(batch):
                any_row = True
                rows = []
                for i, data in zip(part.column(0).to_pylist(), as_bytes(part.column(1))):
                    members = shingle_set(words_of(data, hashes), n)
                    np.add.at(sketch, (members & mask).astype(np.int64), 1)
                    rows.append((_SET, i, len(members), *halves(xxhash.xxh3_128_digest(members.tobytes())), parity_bitmap(members)))
                yield _batch(rows)
        if any_row:
            step = 1 << CHUNK_BITS
            yield _batch([(_SKETCH, k, 0, 0, 0, zlib.compress(sketch[k * step : (k + 1) * step].tobytes(), 1)) for k in range(len(sketch) // step)])

    def _batch(rows):
        kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=list(SETS))

    return df.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, struct_of(SETS))


def frequency_order(described: DataFrame) -> np.ndarray:
    """From the tasks' sketches, a class of document frequency for each cell (one byte each, 2^SKETCH_BITS in all)."""
    chunks = (1 << SKETCH_BITS) >> CHUNK_BITS
    fields = {"chunk": "bigint", "payload": "binary"}

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, data in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                counts = np.frombuffer(zlib.decompress(data), np.int32)
                sums[k] = sums.get(k, 0) + counts.astype(np.int64)
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int64()), pa.array([zlib.compress(np.minimum(x, 2**31 - 1).astype(np.int32).tobytes(), 1) for x in sums.values()], pa.binary())], names=list(fields))

    rows = described.where(F.col("kind") == _SKETCH).select(F.col("doc_id").alias("chunk"), "payload")
    summed = rows.mapInArrow(add, struct_of(fields)).repartition(chunks, "chunk").mapInArrow(add, struct_of(fields)).collect()  # chunks rows, whatever the input
    order = np.zeros(1 << SKETCH_BITS, np.uint8)
    for r in summed:
        counts = np.frombuffer(zlib.decompress(r["payload"]), np.int32)
        order[r["chunk"] << CHUNK_BITS : (r["chunk"] + 1) << CHUNK_BITS] = np.round(6 * np.log2(np.maximum(counts, 1)))
    return order


def prefix_length(n: int, percent: int) -> int:
    return n - -(-percent * n // 100) + 1


def rare_members(docs: DataFrame, n: int, percent: int, order: np.ndarray) -> DataFrame:
    """Of docs (doc_id, text): doc_id, n, h1, h2 and rare (array<bigint>), the members of which a set that qualifies must share one."""
    shared = docs.sparkSession.sparkContext.broadcast(order)  # of fixed size

    def make():
        hashes, classes = WordHashes(), shared.value

        def work(ids: pa.Array, column: pa.Array) -> list[pa.Array]:
            sizes, digests, parts = [], [], []
            for data in as_bytes(column):
                members = shingle_set(words_of(data, hashes), n)
                sizes.append(len(members))
                digests.append(halves(xxhash.xxh3_128_digest(members.tobytes())))
                parts.append(rarest_first(members, classes)[: prefix_length(len(members), percent)] if len(members) else members)
            offsets = np.zeros(len(parts) + 1, np.int32)
            np.cumsum([len(p) for p in parts], out=offsets[1:])
            return [ids, pa.array(sizes, pa.int64()), *(pa.array(x, pa.int64()) for x in zip(*digests)), pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(parts).astype(np.uint64).view(np.int64)))]

        return work

    return emit_rows(docs, make, ["doc_id", "text"], {"doc_id": "bigint", "n": "bigint", "h1": "bigint", "h2": "bigint", "rare": "array<bigint>"})


def _few(df: DataFrame, each=None) -> DataFrame:
    """A hint to broadcast df if it has no more rows (or, with each, no more in all of that) than that allows. df is read twice: give it from a table."""
    n = df.count() if each is None else df.agg(F.sum(each)).first()[0] or 0
    return F.broadcast(df) if n <= BROADCAST_IDS else df


def fetch_sets(requests: DataFrame, docs: DataFrame, n: int, fields: dict[str, str]) -> DataFrame:
    """requests (rep, h1, h2, and an array of structs `wanted` of fields) with a row a struct, and members, the sorted array of the class's set.

    docs has doc_id, text; rep is the id of a document with the class's set, h1 and h2 are the set's digest.
    """
    joined = docs.join(_few(write_scratch(requests, "shingle-requests"), F.size("wanted")), F.col("doc_id") == F.col("rep"))
    names = list(fields)
    kinds = [f.dataType for f in struct_of(fields).fields]

    def make():
        hashes, types = WordHashes(), [pa.bool_() if k.typeName() == "boolean" else pa.int64() for k in kinds]

        def work(column: pa.Array, h1: pa.Array, h2: pa.Array, wanted: pa.Array) -> list[pa.Array]:
            rows, which, sets = [], [], []
            for data, digest, asked in zip(as_bytes(column), zip(h1.to_pylist(), h2.to_pylist()), wanted.to_pylist()):
                members = shingle_set(words_of(data, hashes), n).tobytes()
                if halves(xxhash.xxh3_128_digest(members)) == digest:  # else another text of that id
                    which += [len(sets)] * len(asked)
                    sets.append(members)
                    rows += [tuple(a.values()) for a in asked]
            columns = zip(*rows) if rows else [[]] * len(names)
            return [*(pa.array(c, k) for c, k in zip(columns, types)), pa.array(sets, pa.binary()).take(pa.array(which, pa.int64()))]

        return work

    return emit_rows(joined, make, ["text", "h1", "h2", "wanted"], fields | {"members": "binary"})


def _bitmaps(maps: list[bytes], width: int) -> np.ndarray:
    return np.stack([fold(np.frombuffer(b, "<u8")[None, :], width)[0] for b in maps])


def _differing(x: list[bytes], y: list[bytes]) -> np.ndarray:
    """Bits that differ, pair by pair."""
    out = np.zeros(len(x), np.int64)
    for i, (a, b) in enumerate(zip(x, y)):
        a, b = np.frombuffer(a, "<u8")[None, :], np.frombuffer(b, "<u8")[None, :]
        w = min(a.shape[1], b.shape[1])
        out[i] = np.bitwise_count(fold(a, w) ^ fold(b, w)).sum()
    return out


def pass_bitmaps(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Of pairs (a, b) of classes, those that sizes and bitmaps admit."""
    side = lambda x: classes.select(F.col("c").alias(x), F.col("n").alias(f"n_{x}"), F.col("payload").alias(f"map_{x}"))
    joined = pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b")
    joined = joined.where(100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b"))

    def make():
        def work(na: pa.Array, nb: pa.Array, ma: pa.Array, mb: pa.Array) -> list[pa.Array]:
            differing = _differing(ma.to_pylist(), mb.to_pylist())
            return [pa.array(may_qualify(na.to_numpy(), nb.to_numpy(), differing, percent))]

        return work

    return append_columns(joined, make, ["n_a", "n_b", "map_a", "map_b"], {"admitted": "boolean"}, ["a", "b", "n_b"]).where("admitted").select("a", "b", "n_b")


def qualifies(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """For two sorted arrays of distinct members."""
    both = len(x) + len(y) - len(np.union1d(x, y))
    return 100 * both >= percent * (len(x) + len(y) - both)


LINKS = {"a": "bigint", "b": "bigint"}


def _links(rows: list[tuple[int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in (0, 1)], names=list(LINKS))


def _dealt(df: DataFrame, *keys: str) -> DataFrame:
    """Rows of a key together, many keys a task."""
    return df.repartition(shuffle_partitions(df.sparkSession), *keys).sortWithinPartitions(*keys)


def compare_stars(pairs: DataFrame, classes: DataFrame, docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Of pairs (a: the star's middle, b, n_b), those whose sorted arrays qualify. pairs is read several times: give it from a table."""
    ship_package(pairs.sparkSession)
    salts = pairs.groupBy("a").agg(F.ceil(F.greatest(F.count("*") / TILE_ROWS, F.sum("n_b") / TILE_MEMBERS)).cast("bigint").alias("salts"))
    leaves = pairs.join(salts, "a").select(F.col("b").alias("c"), F.struct(F.col("a").alias("star"), F.pmod(F.xxhash64("b"), "salts").alias("salt"), F.lit(True).alias("leaf"), F.col("b").alias("c")).alias("want"))
    middles = salts.select(F.col("a").alias("c"), "a", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("salts") - 1)).alias("salt")).select("c", F.struct(F.col("a").alias("star"), "salt", F.lit(False).alias("leaf"), "c").alias("want"))
    requests = leaves.unionByName(middles).groupBy("c").agg(F.collect_list("want").alias("wanted"))  # no more than a set's rare members, or a star's salts
    sets = fetch_sets(requests.join(classes.select("c", "rep", "h1", "h2"), "c"), docs, n, {"star": "bigint", "salt": "bigint", "leaf": "boolean", "c": "bigint"})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, middle = None, None
        for batch in batches:
            found = []
            for star, salt, leaf, c, members in zip(*(batch.column(k).to_pylist() for k in range(5))):
                members = np.frombuffer(members, "<u8")
                if (star, salt) != now or not leaf:  # the middle sorts before its leaves
                    now, middle = (star, salt), members
                elif qualifies(middle, members, percent):
                    found.append((star, c))
            yield _links(found)

    return _dealt(sets.select("star", "salt", "leaf", "c", "members"), "star", "salt").sortWithinPartitions("star", "salt", "leaf").mapInArrow(run, struct_of(LINKS))


def with_components(rows: DataFrame, components: DataFrame | None) -> DataFrame:
    """Adds component: that of c, or c itself."""
    if components is None:
        return rows.withColumn("component", F.col("c"))
    named = _few(components.select(F.col("v").alias("__v"), F.col("component").alias("__c")))
    return rows.join(named, F.col("c") == F.col("__v"), "left").withColumn("component", F.coalesce("__c", "c")).drop("__v", "__c")


def open_groups(rows: DataFrame) -> DataFrame:
    """Of rows (key, c, component), those of keys with several components."""
    keys = rows.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo != hi").select("key")
    return rows.join(_few(write_scratch(keys, "open-keys")), "key", "left_semi")  # from a table, so that the join can split a hot group


def star_pairs(rows: DataFrame, seed: int, percent: int) -> DataFrame:
    """(a, b): each row's class b with the class a that a random order puts first in its group, unless one component holds both or their sizes rule it out."""
    draw = F.xxhash64(F.lit(seed), "c")
    leaders = rows.groupBy("key").agg(F.min(F.struct(draw.alias("draw"), F.col("c").alias("a"), F.col("component").alias("own"), F.col("n").alias("n_a"))).alias("first")).select("key", "first.a", "first.own", "first.n_a")
    return rows.join(_few(write_scratch(leaders, "star-middles")), "key").where((F.col("component") != F.col("own")) & (100 * F.least("n", "n_a") >= percent * F.greatest("n", "n_a"))).select("a", F.col("c").alias("b")).distinct()


TILE = ["key", "band", "next", "u", "v"]


def tile_rows(rows: DataFrame, classes: DataFrame, percent: int, most_rows: int = TILE_ROWS, most_members: int = TILE_MEMBERS) -> DataFrame:
    """Rows of groups copied to the tiles in which they meet others: TILE's columns, upper (the side in a tile of two), c, component, n, payload."""
    width = -np.log(percent / 100) if percent < 100 else 1e-9
    sized = rows.withColumn("band", F.floor(F.log(F.col("n")) / F.lit(float(width))).cast("bigint"))
    bands = sized.groupBy("key", "band").agg((F.count("*") > 1).alias("several"), F.ceil(F.greatest(F.count("*") / most_rows, F.sum("n") / most_members)).cast("bigint").alias("salts"))
    bands = write_scratch(bands, "tile-bands")
    above = bands.select("key", (F.col("band") - 1).alias("band"), F.col("salts").alias("salts_above"))
    below = bands.select("key", (F.col("band") + 1).alias("band"), F.col("salts").alias("salts_below"))
    bands = _few(write_scratch(bands.join(above, ["key", "band"], "left").join(below, ["key", "band"], "left"), "tile-salts"))
    dealt = sized.join(bands, ["key", "band"]).withColumn("salt", F.pmod(F.xxhash64("c"), F.col("salts")))
    spread = lambda n: F.sequence(F.lit(0).cast("bigint"), n - 1)
    none = F.array().cast("array<struct<band:bigint,next:boolean,u:bigint,v:bigint,upper:boolean>>")
    tile = lambda band, nxt, u, v, upper: F.struct(band.alias("band"), F.lit(nxt).alias("next"), u.alias("u"), v.alias("v"), upper.alias("upper"))
    own = F.when(F.col("several"), F.transform(spread(F.col("salts")), lambda v: tile(F.col("band"), False, F.least("salt", v), F.greatest("salt", v), F.col("salt") > v))).otherwise(none)  # a row alone in its band meets the next bands only
    up = F.when(F.col("salts_above").isNotNull(), F.transform(spread(F.coalesce("salts_above", F.lit(1).cast("bigint"))), lambda v: tile(F.col("band"), True, F.col("salt"), v, F.lit(False)))).otherwise(none)
    down = F.when(F.col("salts_below").isNotNull(), F.transform(spread(F.coalesce("salts_below", F.lit(1).cast("bigint"))), lambda v: tile(F.col("band") - 1, True, v, F.col("salt"), F.lit(True)))).otherwise(none)
    tiles = dealt.select("key", "c", "component", "n", F.explode(F.concat(own, up, down)).alias("t")).select("key", "t.*", "c", "component", "n")
    return tiles.join(classes.select("c", "payload"), "c")


def admitted_rows(tiles: DataFrame, percent: int) -> DataFrame:
    """Rows of tiles that a bitmap admits beside a row of another component: s1, s2 (the digest of a tile's rows left), c, component, n; a row for each (s1, s2, c)."""
    ship_package(tiles.sparkSession)
    fields = {"s1": "bigint", "s2": "bigint", "c": "bigint", "component": "bigint", "n": "bigint"}

    def left(c: np.ndarray, component: np.ndarray, n: np.ndarray, upper: np.ndarray, maps: list[bytes]) -> np.ndarray:
        """Places of a tile's rows that stay."""
        if component.min() == component.max():
            return np.zeros(0, np.int64)
        bits = _bitmaps(maps, min(map(len, maps)) // 8)
        stay, one_side = np.zeros(len(c), bool), not upper.any()
        for i in range(len(c) - 1):
            other = i + 1 + np.flatnonzero((component[i + 1 :] != component[i]) & (one_side | (upper[i + 1 :] != upper[i])) & (100 * np.minimum(n[i + 1 :], n[i]) >= percent * np.maximum(n[i + 1 :], n[i])))
            if len(other):
                other = other[may_qualify(n[other], n[i], np.bitwise_count(bits[other] ^ bits[i]).sum(1).astype(np.int64), percent)]
                stay[other] = True
                stay[i] |= len(other) > 0
        return np.flatnonzero(stay)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, starts in whole_runs(batches, len(TILE)):
            c, component, n = (batch.column(k).to_numpy() for k in (5, 6, 7))
            upper, maps, out = batch.column(8).to_numpy(zero_copy_only=False), batch.column(9), []
            for a, b in zip(starts, starts[1:]):
                if b - a > 1:
                    some = left(c[a:b], component[a:b], n[a:b], upper[a:b], maps.slice(a, b - a).to_pylist())
                    if len(some):
                        some = some[np.argsort(c[a + some])] + a
                        s1, s2 = halves(xxhash.xxh3_128_digest(c[some].tobytes()))
                        out.append((np.full(len(some), s1), np.full(len(some), s2), c[some], component[some], n[some]))
            columns = [np.concatenate(x) for x in zip(*out)] if out else [np.zeros(0, np.int64)] * 5
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], names=list(fields))

    return _dealt(tiles.select(*TILE, "c", "component", "n", "upper", "payload"), *TILE).mapInArrow(run, struct_of(fields)).dropDuplicates(["s1", "s2", "c"])


def forest(component: np.ndarray, members: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Places of rows that are linked, as few pairs as tie what is tied; rows of one component count as tied already."""
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        while parent.get(x, x) != x:
            parent[x] = x = parent.get(parent[x], parent[x])
        return x

    found = []
    flat, sizes = np.concatenate(members), np.array([len(m) for m in members])
    number = np.unique(flat, return_inverse=True)[1]
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    marked = np.zeros(number.max() + 1, bool)
    for i in range(len(members) - 1):
        own = number[starts[i] : starts[i] + sizes[i]]
        marked[own] = True
        both = np.add.reduceat(marked[number], starts, dtype=np.int64)[i + 1 :]
        marked[own] = False
        for j in (i + 1 + np.flatnonzero(100 * both >= percent * (sizes[i] + sizes[i + 1 :] - both))).tolist():
            a, b = find(int(component[i])), find(int(component[j]))
            if a != b:
                parent[max(a, b)] = min(a, b)
                found.append((i, j))
    return found


def compare_tiles(rows: DataFrame, classes: DataFrame, docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Links (a, b) that tie the rows of each tile (rows as admitted_rows() gives them, from a table) that are tied by any."""
    ship_package(rows.sparkSession)
    fields = {"s1": "bigint", "s2": "bigint", "c": "bigint", "component": "bigint"}
    requests = rows.groupBy("c").agg(F.collect_list(F.struct(*fields)).alias("wanted"))  # no more than a set's tiles
    sets = fetch_sets(requests.join(classes.select("c", "rep", "h1", "h2"), "c"), docs, n, fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, starts in whole_runs(batches, 2):
            c, component, found = batch.column(2).to_numpy(), batch.column(3).to_numpy(), []
            for a, b in zip(starts, starts[1:]):
                if b - a > 1:
                    members = [np.frombuffer(m, "<u8") for m in batch.column(4).slice(a, b - a).to_pylist()]
                    found += [(int(c[a + i]), int(c[a + j])) for i, j in forest(component[a:b], members, percent)]
            yield _links(found)

    return _dealt(sets, "s1", "s2").mapInArrow(run, struct_of(LINKS))


def class_table(documents: DataFrame, seeds: int = 64) -> tuple[DataFrame, int]:
    """c, h1, h2, rep (the smallest id), n, payload, a row a set, and the seed of its names. documents is read often: give it from a table."""
    first = Window.partitionBy("h1", "h2").orderBy("doc_id")
    named = write_scratch(documents.withColumn("place", F.row_number().over(first)).where("place = 1").select("h1", "h2", F.col("doc_id").alias("rep"), "n", "payload"), "shingle-classes")
    for seed in range(seeds):
        classes = named.withColumn("c", class_name(seed))
        counts = classes.groupBy("c").agg(F.count("*").alias("k")).agg(F.max("k").alias("most")).first()
        if (counts["most"] or 1) == 1:
            return classes, seed
    raise RuntimeError(f"two sets share a name under each of {seeds} seeds")


def class_name(seed: int):
    return F.xxhash64(F.lit(seed), "h1", "h2")


def near_components(df: DataFrame, n: int, percent: int, doc_id: str = "doc_id", text: str = "text", stars: int = 2) -> DataFrame:
    """doc_id, n_shingles, component_id, a row for each of df's: two documents link if 100 * overlap >= percent * union."""
    described = write_scratch(describe(df, n, doc_id, text), "shingle-sets")
    order = frequency_order(described)
    documents = described.where(F.col("kind") == _SET).select("doc_id", "n", "h1", "h2", "payload")
    inside = (F.col("n") > 0) & F.col("doc_id").isNotNull()
    classes, seed = class_table(documents.where(inside))
    docs = df.where(F.col(doc_id).isNotNull()).select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    reps = _few(classes.select(F.col("rep").alias("doc_id"), "h1", "h2"))
    own = ["doc_id", "h1", "h2"]
    # a row of the set's first document; an id's other texts have their own sets, and repeated rows count once
    rare = rare_members(docs.join(reps.select("doc_id").distinct(), "doc_id", "left_semi"), n, percent, order).join(reps, own, "left_semi")
    repeated = documents.where(inside).groupBy(*own).agg(F.count("*").alias("k")).agg(F.max("k").alias("most")).first()["most"] or 1
    rare = write_scratch((rare.dropDuplicates(own) if repeated > 1 else rare).select(class_name(seed).alias("c"), "n", "rare"), "shingle-rare")
    rows = rare.select(F.explode("rare").alias("key"), "c", "n")
    same = [F.bit_xor(F.xxhash64(F.lit(s), "c")).alias(f"x{s}") for s in range(2)]
    shared = rows.groupBy("key").agg(F.count("*").cast("int").alias("members"), *same).where("members > 1")
    shared = shared.groupBy("members", "x0", "x1").agg(F.min("key").alias("key")).select("key", "members")  # families share many members; one group of the same classes is enough
    groups = write_scratch(rows.join(_few(write_scratch(shared, "shared-members")), "key"), "shingle-groups")
    links, components = None, None
    for step in range(stars + 1):
        placed = with_components(groups if not step else groups.where("members > 2"), components)  # the first star compares all of a group of two
        if step:
            placed = write_scratch(open_groups(placed), "shingle-open")
        if step < stars:
            pairs = write_scratch(pass_bitmaps(star_pairs(placed, step, percent), classes, percent), "shingle-pairs")
            found = compare_stars(pairs, classes, docs, n, percent)
        else:
            left = write_scratch(admitted_rows(tile_rows(placed, classes, percent), percent), "shingle-tiles")
            found = compare_tiles(left, classes, docs, n, percent)
        found = write_scratch(found, "shingle-links")
        links = found if links is None else links.unionByName(found)
        components = connected_components(links)
    by_class = with_components(classes.select("c", "rep"), components)
    least = by_class.groupBy("component").agg(F.min("rep").alias("component_id"))
    tied = write_scratch(by_class.join(components.select(F.col("v").alias("c")), "c", "left_semi").join(least, "component").select("c", F.col("component_id").alias("tied")), "shingle-tied")
    alone = classes.select("h1", "h2", "c", "rep")
    result = documents.select("doc_id", "n", "h1", "h2").join(alone, ["h1", "h2"], "left").join(_few(tied), "c", "left")
    return result.select("doc_id", F.col("n").alias("n_shingles"), F.when((F.col("n") > 0) & F.col("doc_id").isNotNull(), F.coalesce("tied", "rep")).otherwise(F.col("doc_id")).alias("component_id"))
