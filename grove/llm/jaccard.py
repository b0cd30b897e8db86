"""N-gram Jaccard join: size-banded tiles, bitmap signatures, exact sorted-array intersection.

1. A pass over all texts finds shingles that recur often, so that every set can be ordered rare first. This
   only orders: any fixed order gives the same links.
2. Two sets with Jaccard >= t share an element of their prefixes (the first n - ceil(t*n) + 1
   elements in that order). Rows that share a prefix shingle form a tile; inside it rows are in
   order of set size and split in bands, as only sizes within a factor t can link.
3. In each band all rows are paired with the band's first row (a star: linear in the tile).
4. Signatures (hashed parity bitmaps) bound the overlap from above: the number of differing
   bits is at most the size of the symmetric difference. What remains is verified by exact
   intersection of sorted arrays.
5. Connected components of those links; in tiles that still hold several components, rows first
   meet their nearest rows in other components, which joins most of what belongs together, and
   what is left is compared in full, so no link that could join two components is missed. Tiles
   too large for one task are cut in blocks, and each pair of blocks is a task of its own.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .store import materialise, neutral
from .textblocks import frugal, mix, shingle_sets

WORDS = 5
NUMERATOR, DENOMINATOR = 75, 100
SIGNATURE_BITS = 512, 1 << 17  # least and most bits; in between four times the set's size, as a power of two
HEAVY_LIMIT = 1 << 17  # how many frequent shingles the order knows of; a bound on the broadcast (2 MB)
HEAVY_CHUNK, HEAVY_LOCAL = 1 << 20, 4  # a worker counts so many shingles at a time, and names those that recur so often among them
TILE_ROWS = 4096  # rows of one tile that one task takes
FILTER_BITS = 1 << 23
RANKED = 62  # tiles whose members a bitmap of one long names
NEAREST = 2  # candidates a row names in each cell, before all candidates are compared
STAR_SHARE = 8  # stars go on while a round adds at least one link for so many known; what they leave is compared in full


def prefix_length(n: int) -> int:
    return n - (NUMERATOR * n + DENOMINATOR - 1) // DENOMINATOR + 1


def set_id(u: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(u.tobytes(), digest_size=8).digest(), "little", signed=True)


def signature(u: np.ndarray) -> bytes:
    """Parity bitmap: bit i is the number of elements hashed to i, modulo two."""
    bits = min(SIGNATURE_BITS[1], max(SIGNATURE_BITS[0], 1 << (4 * len(u) - 1).bit_length()))
    counts = np.bincount((u >> np.uint64(20)).astype(np.int64) & (bits - 1), minlength=bits)
    return np.packbits((counts & 1).astype(np.uint8), bitorder="little").tobytes()


def coarse(sig: bytes) -> list[int]:
    """The signature folded to its smallest size, as eight longs."""
    a = np.frombuffer(sig, np.uint64)
    while len(a) > SIGNATURE_BITS[0] // 64:
        a = a[: len(a) // 2] ^ a[len(a) // 2 :]
    return a.view(np.int64).tolist()


def differing_bits(x: bytes, y: bytes) -> int:
    """Bits in which two signatures differ; the longer one is folded, as parities of halves add up."""
    a, b = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
    while len(a) > len(b):
        a = a[: len(a) // 2] ^ a[len(a) // 2 :]
    while len(b) > len(a):
        b = b[: len(b) // 2] ^ b[len(b) // 2 :]
    return int(np.bitwise_count(a ^ b).sum())


def _features(chunk: int, local: int):
    """One row per text; and, with a shingle instead of a row id, the shingles that occur at least
    ``local`` times in a chunk of the task's input, with their counts."""
    names = ["rid", "n", "sid", "sig", "named", "coarse", "shingle"]

    def flush(held):
        held.sort()
        starts = np.flatnonzero(np.append(True, held[1:] != held[:-1]))
        counts = np.diff(np.append(starts, len(held)))
        values, counts = held[starts[counts >= local]], counts[counts >= local]
        none = lambda t: pa.nulls(len(values), t)
        return pa.RecordBatch.from_arrays(
            [none(pa.int64()), pa.array(counts.astype(np.int64)), none(pa.int64()), none(pa.binary()), none(pa.bool_()), none(pa.list_(pa.int64())), pa.array(values.view(np.int64))], names)

    @frugal
    def run(batches):
        held, at = np.empty(chunk, np.uint64), 0  # one buffer, filled again and again
        for b in batches:
            sizes, sids, sigs, folded = [], [], [], []
            for _, u in shingle_sets(b.column(1), WORDS):
                sizes.append(len(u))
                sids.append(set_id(u) if len(u) else None)
                sigs.append(signature(u) if len(u) else None)
                folded.append(coarse(sigs[-1]) if len(u) else None)
                while len(u):
                    part = u[: chunk - at]
                    held[at : at + len(part)] = part
                    at, u = at + len(part), u[len(part) :]
                    if at == chunk:
                        yield flush(held)
                        at = 0
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(sizes, pa.int64()), pa.array(sids, pa.int64()), pa.array(sigs, pa.binary()), b.column(2), pa.array(folded, pa.list_(pa.int64())), pa.nulls(b.num_rows, pa.int64())], names)
        if at:
            yield flush(held[:at])

    return run


def _prefixes(heavy, tile_rows: int):
    @frugal
    def run(batches):
        order = np.argsort(heavy.value[0])
        known, counts = heavy.value[0][order], heavy.value[1][order]
        seen: set[int] = set()
        for b in batches:
            shingles, sids, sizes, salts, places = [], [], [], [], []
            for _, u in shingle_sets(b.column(1), WORDS):
                n = len(u)
                if not n or (sid := set_id(u)) in seen:
                    continue
                seen.add(sid)
                p, salt = prefix_length(n), np.zeros(0, np.int32)
                if len(known):
                    at = np.minimum(np.searchsorted(known, u), len(known) - 1)
                    hit = known[at] == u
                    rare = u[~hit]
                    if len(rare) < p:
                        common, often = u[hit], counts[at[hit]]
                        by = np.lexsort((common, often))[: p - len(rare)]
                        # parts of a tile that has several are numbered from 1
                        salt = np.where(often[by] < tile_rows, 0, 1 + np.int64(sid & 0x7FFFFFFF) % (1 + often[by] // tile_rows)).astype(np.int32)
                        rare = np.concatenate([rare, common[by]])
                    u = rare
                take = u[:p]
                shingles.append(take)
                salts.append(np.concatenate([np.zeros(len(take) - len(salt), np.int32), salt]))
                sids.append(np.full(len(take), sid, np.int64))
                sizes.append(np.full(len(take), n, np.int32))
                places.append(np.arange(len(take), dtype=np.int32))
            if shingles:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate(shingles).view(np.int64)), pa.array(np.concatenate(salts)), pa.array(np.concatenate(sids)), pa.array(np.concatenate(sizes)), pa.array(np.concatenate(places))],
                    ["shingle", "salt", "sid", "n", "pos"])

    return run


def _runs(batches, keys: int):
    """Whole groups of a stream sorted by its first ``keys`` columns: (columns, group starts) chunk by chunk.

    Only the rows of the last, still open group are carried on to the next chunk.
    """
    rest = None
    for b in batches:
        cols = [c.to_numpy(zero_copy_only=False) for c in b.columns]
        if rest is not None:
            cols = [np.concatenate([r, c]) for r, c in zip(rest, cols, strict=True)]
        if not len(cols[0]):
            continue
        new = np.zeros(len(cols[0]), bool)
        new[0] = True
        for c in cols[:keys]:
            new[1:] |= c[1:] != c[:-1]
        starts = np.flatnonzero(new)
        cut = int(starts[-1])
        if cut:
            yield [c[:cut] for c in cols], starts[:-1]
        rest = [c[cut:] for c in cols]
    if rest is not None and len(rest[0]):
        yield rest, np.zeros(1, np.int64)


def _can_link(n, pos, m, qos):
    """Whether sizes n, m allow a link whose first common prefix element stands at pos, qos: all common ones follow there."""
    least = (NUMERATOR * (n + m) + NUMERATOR + DENOMINATOR - 1) // (NUMERATOR + DENOMINATOR)
    return np.minimum(np.minimum(n - pos, m - qos), np.minimum(n, m)) >= least


@frugal
def _stars(batches):
    """kind 0: pair (first row of a band, other row); kind 1: row of a tile of three or more or of several parts; kind 2: leader of a salted part."""
    for (shingle, salt, n, pos, sid), starts in _runs(batches, 2):
        n, pos = n.astype(np.int64), pos.astype(np.int64)
        sizes = np.diff(np.append(starts, len(shingle)))
        two = starts[sizes == 2]
        ok = _can_link(n[two], pos[two], n[two + 1], pos[two + 1]) & (sid[two] != sid[two + 1])
        lefts, rights = [sid[two[ok]]], [sid[two[ok] + 1]]
        for a, m in zip(starts[sizes > 2], sizes[sizes > 2], strict=True):
            ids, size, at = sid[a : a + m], n[a : a + m], pos[a : a + m]
            lo = 0
            while lo < m:
                hi = int(np.searchsorted(size * NUMERATOR, size[lo] * DENOMINATOR, "right"))
                other = ids[lo + 1 : hi][_can_link(size[lo], at[lo], size[lo + 1 : hi], at[lo + 1 : hi]) & (ids[lo + 1 : hi] != ids[lo])]
                if len(other):
                    lefts.append(np.full(len(other), ids[lo]))
                    rights.append(other)
                lo = hi
        a, b = np.concatenate(lefts), np.concatenate(rights)
        pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
        tile = np.flatnonzero(np.repeat((sizes > 2) | (salt[starts] > 0), sizes))
        parted = starts[salt[starts] > 0]
        zeros = np.zeros(pairs.shape[1], np.int32)
        kind = np.concatenate([zeros, np.full(len(tile), 1, np.int32), np.full(len(parted), 2, np.int32)])
        at = np.concatenate([tile, parted])
        a, b = np.concatenate([pairs[0], shingle[at]]), np.concatenate([pairs[1], sid[at]])
        size, place = (np.concatenate([zeros, c[at].astype(np.int32)]) for c in (n, pos))
        for lo in range(0, len(a), 100_000):
            s = slice(lo, lo + 100_000)
            yield pa.RecordBatch.from_arrays([pa.array(c[s]) for c in (kind, a, b, size, place)], ["kind", "a", "b", "n", "pos"])


def _candidates(batches):
    """Per cell and block of its rows, pairs in different components whose sizes, places and coarse signatures can link:
    (number of the cell, ids of one side, ids of the other, bound of each pair's similarity).

    A pair that meets in several of the ranked tiles is looked at in the first of them only: ranks
    follow the order of prefixes, so that is where its first common element stands, if in any of them.
    """
    cell = 0
    for (_, i, j, side, n, pos, sid, root, rank, member, *longs), starts in _runs(batches, 3):
        bits = np.stack(longs, axis=1).view(np.uint64)
        n, pos = n.astype(np.int64), pos.astype(np.int64)
        for a, z in zip(starts, np.append(starts[1:], len(n)), strict=True):
            cell += 1
            first = np.flatnonzero(side[a:z] == i[a]) + a
            sooner = np.int64((1 << int(rank[a])) - 1)
            second = first if i[a] == j[a] else np.flatnonzero(side[a:z] == j[a]) + a
            for lo in range(0, len(first), 64):
                x = first[lo : lo + 64, None]
                ok = (root[x] != root[second]) & (member[x] & member[second] & sooner == 0) & _can_link(n[x], pos[x], n[second], pos[second])
                if second is first:
                    ok &= x < second
                p, q = np.nonzero(ok)
                if len(p):
                    u, v = x[p, 0], second[q]
                    most = (n[u] + n[v] - np.bitwise_count(bits[u] ^ bits[v]).sum(axis=1).astype(np.int64)) // 2
                    near = most * DENOMINATOR >= NUMERATOR * (n[u] + n[v] - most)
                    u, v, most = u[near], v[near], most[near]
                if len(p) and len(u):
                    yield cell, sid[u], sid[v], most / (n[u] + n[v] - most)


@frugal
def _across(batches):
    """All candidates, each pair once a task at most as often as its buffer is emptied."""

    def flush(parts):
        a, b = (np.concatenate(c) for c in zip(*parts, strict=True))
        u = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
        return pa.RecordBatch.from_arrays([pa.array(u[0]), pa.array(u[1])], ["a", "b"])

    parts, held = [], 0
    for _, a, b, _ in _candidates(batches):
        parts.append((a, b))
        held += len(a)
        if held > 200_000:
            yield flush(parts)
            parts, held = [], 0
    if parts:
        yield flush(parts)


@frugal
def _nearest(batches):
    """The NEAREST best candidates of every row of a cell, as pairs (a, b); a pair of nulls tells that a cell has more of them."""

    def best(rows, others, bound):
        by = np.lexsort((others, -bound, rows))
        rows, others, bound = rows[by], others[by], bound[by]
        starts = np.flatnonzero(np.append(True, rows[1:] != rows[:-1]))
        nth = np.arange(len(rows)) - np.repeat(starts, np.diff(np.append(starts, len(rows))))
        return tuple(c[nth < NEAREST] for c in (rows, others, bound))

    def finish(kept, seen):
        if kept is None:
            return None, False
        u = np.unique(np.stack([np.minimum(kept[0], kept[1]), np.maximum(kept[0], kept[1])]), axis=1)
        return u, u.shape[1] < seen

    def batch(pairs, more):
        a, b = (pa.array(np.concatenate([u[k] for u in pairs])) for k in (0, 1))
        none = pa.nulls(int(more), pa.int64())
        return pa.RecordBatch.from_arrays([pa.concat_arrays([a, none]), pa.concat_arrays([b, none])], ["a", "b"])

    at, kept, seen, out, held, some = 0, None, 0, [], 0, False
    for cell, a, b, bound in _candidates(batches):
        if cell != at:
            u, more = finish(kept, seen)
            if u is not None:
                out.append(u)
                held += u.shape[1]
                some |= more
            if held > 200_000:
                yield batch(out, some)
                out, held, some = [], 0, False
            at, kept, seen = cell, None, 0
        seen += len(a)
        mine = (np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([bound, bound]))
        kept = best(*(mine if kept is None else (np.concatenate(c) for c in zip(kept, mine, strict=True))))
    u, more = finish(kept, seen)
    if u is not None:
        out.append(u)
    if out:
        yield batch(out, some | more)


@frugal
def _bounded(batches):
    """Keeps the pairs whose signatures allow enough overlap."""
    for b in batches:
        keep = []
        for n, m, x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), b.column(4), b.column(5), strict=True):
            most = min((n + m - differing_bits(x.as_buffer(), y.as_buffer())) // 2, n, m)
            keep.append(most * DENOMINATOR >= NUMERATOR * (n + m - most))
        yield b.select([0, 1]).filter(pa.array(keep, pa.bool_()))


@frugal
def _verified(batches):
    for b in batches:
        keep = []
        for x, y in zip(b.column(2), b.column(3), strict=True):
            u, v = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
            at = np.searchsorted(v, u)
            both = int((v[np.minimum(at, len(v) - 1)] == u).sum())
            keep.append(DENOMINATOR * both >= NUMERATOR * (len(u) + len(v) - both))
        yield b.select([0, 1]).filter(pa.array(keep, pa.bool_()))


def _filter_hash(ids: np.ndarray) -> np.ndarray:
    return (mix(ids.view(np.uint64)) % np.uint64(FILTER_BITS)).astype(np.int64)


def _chosen_sets(bits):
    @frugal
    def run(batches):
        mask = bits.value
        for b in batches:
            rid = b.column(0).to_numpy()
            want = mask[_filter_hash(rid)]
            if not want.any():
                continue
            b = b.filter(pa.array(want))
            sid, packed = [], []
            for _, u in shingle_sets(b.column(1), WORDS):
                sid.append(set_id(u) if len(u) else None)
                packed.append(u.tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sid, pa.int64()), pa.array(packed, pa.binary())], ["rid", "sid", "elements"])

    return run


def _marks(batches):
    for b in batches:
        at = np.unique(_filter_hash(b.column(0).to_numpy()))
        words = np.unique(at >> 6)
        value = np.zeros(len(words), np.uint64)
        np.bitwise_or.at(value, np.searchsorted(words, at >> 6), np.uint64(1) << (at & 63).astype(np.uint64))
        yield pa.RecordBatch.from_arrays([pa.array(words), pa.array(value.view(np.int64))], ["word", "bits"])


class NgramJaccardJoin:
    """Links texts whose 5-word shingle sets have Jaccard >= 0.75.

    ``classes(docs, id_col, text_col)`` returns the input's rows as (id, n_shingles,
    component_id): component_id is the smallest id reachable by links, its own included.
    Null text counts as empty; empty texts have no shingles and link with nothing, so their
    component is their own id. A null id takes part in links but never names a component; a
    group with null ids only gets null. Repeated rows stay and share a component. Other columns are ignored.
    """

    def __init__(self, tile_rows: int = TILE_ROWS, heavy_chunk: int = HEAVY_CHUNK, heavy_local: int = HEAVY_LOCAL, heavy_limit: int = HEAVY_LIMIT):
        """Sizes of work, which do not change the result: rows of a tile in one task, and what counts as a frequent shingle."""
        self.tile_rows, self.heavy_chunk, self.heavy_local, self.heavy_limit = tile_rows, heavy_chunk, heavy_local, heavy_limit

    def classes(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        # rid stands for a row where a key is needed, also for rows without an id
        docs, _, (doc, text) = neutral(docs, id_col, text_col)
        src = docs.select(F.col(doc).cast("long").alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
        src = src.select(F.coalesce("id", F.xxhash64("text")).alias("rid"), "text", F.col("id").isNotNull().alias("named"))
        feats = src.select("rid", "text", "named").mapInArrow(_features(self.heavy_chunk, self.heavy_local), "rid long, n long, sid long, sig binary, named boolean, coarse array<long>, shingle long")
        feats = materialise(feats, "nj-features")
        often = feats.where("shingle is not null").groupBy("shingle").agg(F.sum("n").alias("n"))
        feats = feats.where("shingle is null")
        reps = feats.where("sid is not null").groupBy("sid").agg(F.min("rid").alias("rid"), F.first("n").alias("n"), F.first("sig").alias("sig"), F.first("coarse").alias("coarse"))
        reps = materialise(reps, "nj-reps")
        links = self.links(src.select("rid", "text"), reps, often)
        roots = connected_components(links, "nj-cc")
        named = feats.select(F.when(F.col("named"), F.col("rid")).alias("id"), "n", "sid")
        classes = named.where("sid is not null").groupBy("sid").agg(F.min("id").alias("least_id"))
        classes = classes.join(roots.select(F.col("node").alias("sid"), "root"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
        groups = classes.groupBy("root").agg(F.min("least_id").alias("component_id"))
        by_sid = materialise(classes.join(groups, "root").select("sid", "component_id"), "nj-classes")
        return named.join(by_sid, "sid", "left").select(
            F.col("id").alias(id_col), F.col("n").alias("n_shingles"),
            F.when(F.col("sid").isNull(), F.col("id")).otherwise(F.col("component_id")).alias("component_id"))

    def links(self, src: DataFrame, reps: DataFrame, often: DataFrame) -> DataFrame:
        """Edges (a, b) between distinct sets that connect what verified links connect: links, and rows with their component's root."""
        spark = src.sparkSession
        top = often.orderBy(F.desc("n"), "shingle").limit(self.heavy_limit).toPandas()
        heavy = spark.sparkContext.broadcast((top["shingle"].to_numpy(np.int64).view(np.uint64), top["n"].to_numpy(np.int64)))
        rows = src.mapInArrow(_prefixes(heavy, self.tile_rows), "shingle long, salt int, sid long, n int, pos int")
        tiles = rows.select("shingle", "salt", "n", "pos", "sid").repartition("shingle", "salt").sortWithinPartitions("shingle", "salt", "n", "pos", "sid")
        tiles = materialise(tiles.mapInArrow(_stars, "kind int, a long, b long, n int, pos int"), "nj-tiles")
        lead = tiles.where("kind = 2").select(F.col("a").alias("shingle"), F.lit(0).alias("salt"), "n", "pos", F.col("b").alias("sid"))
        lead = lead.repartition("shingle").sortWithinPartitions("shingle", "n", "pos", "sid").mapInArrow(_stars, "kind int, a long, b long, n int, pos int")
        pairs = materialise(tiles.where("kind = 0").select("a", "b").union(lead.where("kind = 0").select("a", "b")).distinct(), "nj-pairs")
        found = materialise(self.verify(pairs, src, reps), "nj-links")
        rows = tiles.where("kind = 1").select(F.col("a").alias("shingle"), F.col("b").alias("sid"), "n", "pos")
        tested, known, fresh = pairs, found.count(), 1
        while fresh:
            # what a tile's first row did not reach gets a star of its own, as long as that joins much
            roots = connected_components(found, "nj-star")
            # from here on one edge a row says what is connected
            found = roots.select(F.col("node").alias("a"), F.col("root").alias("b")).where("a <> b")
            rest = rows.join(roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
            rest = materialise(rest, "nj-rest")
            lead = rest.groupBy("shingle").agg(F.min(F.struct("n", "pos", "sid", "root")).alias("f"), F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("m")).where("lo <> hi")
            parts = F.ceil(F.col("m") / self.tile_rows).cast("int").alias("parts")  # of a tile too large for one task
            left = rest.join(lead.select("shingle", F.col("f.root").alias("lead"), parts), "shingle").where("root <> lead")
            # and the first of those rows meets the whole tile, which bridges components
            head = left.groupBy("shingle").agg(F.min(F.struct("n", "pos", "sid", "root")).alias("p"))
            least = F.ceil(NUMERATOR * (F.col("n") + F.col("p.n")) / (NUMERATOR + DENOMINATOR))
            most = F.least(F.col("n") - F.col("pos"), F.col("p.n") - F.col("p.pos"))
            bridges = rest.join(head, "shingle").where((F.col("root") != F.col("p.root")) & (most >= least)).select(
                F.least("sid", "p.sid").alias("a"), F.greatest("sid", "p.sid").alias("b"))
            left = left.select("shingle", F.pmod(F.xxhash64("sid"), "parts").cast("int").alias("salt"), "n", "pos", "sid")
            stars = left.repartition("shingle", "salt").sortWithinPartitions("shingle", "salt", "n", "pos", "sid").mapInArrow(_stars, "kind int, a long, b long, n int, pos int")
            stars = materialise(stars.where("kind = 0").select("a", "b").union(bridges).distinct().join(tested, ["a", "b"], "left_anti"), "nj-stars")
            more = materialise(self.verify(stars, src, reps), "nj-links")
            new = more.count()
            tested, found = tested.union(stars), found.union(more)
            fresh = new * STAR_SHARE >= known > 0
            known += new
        # the largest tiles' shingles come in the order of prefixes: rare ones by value, then by frequency
        counts = dict(zip(top["shingle"].tolist(), top["n"].tolist(), strict=True))
        found, cells = self.cells(rows, found, reps, counts)
        while True:
            # every row meets its nearest rows in other components, as long as that joins much
            near = materialise(cells.mapInArrow(_nearest, "a long, b long").distinct(), "nj-nearest")
            pairs = materialise(near.where("a is not null").join(tested, ["a", "b"], "left_anti"), "nj-pairs2")
            whole = not near.where("a is null").take(1)
            if met := pairs.count():
                links = materialise(self.verify(pairs, src, reps), "nj-links2")
                new = links.count()
                tested, found = tested.union(pairs), found.union(links)
            if whole:
                return found
            if not met or new * STAR_SHARE < met:
                break
            found, cells = self.cells(rows, found, reps, counts)
        if met and new:
            found, cells = self.cells(rows, found, reps, counts)
        pairs = cells.mapInArrow(_across, "a long, b long").distinct().join(tested, ["a", "b"], "left_anti")
        return found.union(materialise(self.verify(pairs, src, reps), "nj-links3"))

    def cells(self, rows: DataFrame, found: DataFrame, reps: DataFrame, counts: dict[int, int]) -> tuple[DataFrame, DataFrame]:
        """``found`` as one edge a row, and the rows of tiles with several components, by pairs of blocks."""
        spark = rows.sparkSession
        roots = connected_components(found, "nj-star")
        found = roots.select(F.col("node").alias("a"), F.col("root").alias("b")).where("a <> b")
        rows = rows.join(roots.withColumnRenamed("node", "sid"), "sid", "left").withColumn("root", F.coalesce("root", "sid"))
        rows = materialise(rows, "nj-rest")
        seen = reps.select("sid", *[F.col("coarse")[k].alias(f"c{k}") for k in range(SIGNATURE_BITS[0] // 64)])
        mixed = rows.groupBy("shingle").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("m")).where("lo <> hi")
        mixed = materialise(mixed.select("shingle", "m"), "nj-mixed")
        large = sorted((r["shingle"] for r in mixed.orderBy(F.desc("m"), "shingle").limit(RANKED).collect()), key=lambda v: (counts.get(v, 0), v % 2**64))
        ranks = F.broadcast(spark.createDataFrame([(v, r) for r, v in enumerate(large)], "shingle long, rank int"))
        member = rows.join(ranks, "shingle").groupBy("sid").agg(F.bit_or(F.expr("shiftleft(1L, rank)")).alias("member"))
        seen = seen.join(member, "sid", "left").select("sid", F.coalesce("member", F.lit(0).cast("long")).alias("member"), *seen.columns[1:])
        tiles_left = mixed.join(ranks, "shingle", "left").select("shingle", F.ceil(F.col("m") / self.tile_rows).cast("int").alias("k"), F.coalesce("rank", F.lit(0)).alias("rank"))
        cells = rows.join(tiles_left, "shingle").join(seen, "sid")
        cells = cells.withColumn("block", F.pmod(F.xxhash64("sid"), F.col("k")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("k") - 1)))
        cells = cells.select("shingle", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), F.col("block").alias("side"), "n", "pos", "sid", "root", "rank", *seen.columns[1:])
        return found, cells.repartition("shingle", "i", "j").sortWithinPartitions("shingle", "i", "j", "side", "n", "pos", "sid")

    def verify(self, pairs: DataFrame, src: DataFrame, reps: DataFrame) -> DataFrame:
        spark = src.sparkSession
        side = lambda c: reps.select(F.col("sid").alias(c), F.col("n").alias(f"n_{c}"), F.col("sig").alias(f"sig_{c}"))
        near = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "n_a", "n_b", "sig_a", "sig_b")
        near = materialise(near.mapInArrow(_bounded, "a long, b long"), "nj-near")
        need = near.select(F.col("a").alias("sid")).union(near.select("b")).distinct().join(reps.select("sid", "rid"), "sid")
        need = materialise(need, "nj-need")
        words = need.select("rid").mapInArrow(_marks, "word long, bits long").groupBy("word").agg(F.bit_or("bits").alias("bits")).collect()
        mask = np.zeros(FILTER_BITS // 64, np.uint64)
        for w in words:  # at most FILTER_BITS / 64 rows, whatever the input
            mask[w["word"]] = np.uint64(w["bits"] & 0xFFFFFFFFFFFFFFFF)
        bits = spark.sparkContext.broadcast(np.unpackbits(mask.view(np.uint8), bitorder="little").astype(bool))
        sets = src.mapInArrow(_chosen_sets(bits), "rid long, sid long, elements binary")
        sets = sets.join(need, ["rid", "sid"], "left_semi").dropDuplicates(["rid", "sid"]).select("sid", "elements")
        sets = materialise(sets, "nj-sets")
        half = lambda c: sets.select(F.col("sid").alias(c), F.col("elements").alias(f"set_{c}"))
        both = near.join(half("a"), "a").join(half("b"), "b").select("a", "b", "set_a", "set_b")
        return both.mapInArrow(_verified, "a long, b long")
