"""N-gram Jaccard join by vertical partitioning.

The global order of all shingles (by hash) is cut into fragments. A document's set falls into one segment per
fragment, and fragments are worked on apart from each other:

1. ``_cut``: each task reads whole texts, forms the distinct shingles and deals their hashes out to the fragments, as
   one block of bytes for each fragment and some MB of text. Equal sets within a block are sent once.
2. ``_shared``: in its fragment, a shingle found in two different sets or more goes on, with its frequency. All others
   are done with: they add to a set's size only.
3. ``_survivors``: a set's segments meet again. With t = 75/100, a partner must share ceil(t * size) shingles, so a set
   with fewer shared ones has no partner. Those left are ordered from rare to frequent (the unshared ones count as the
   rarest); of two sets that link, one of the first size - ceil(t * size) + 1 of the larger is among the first
   size - ceil(2t / (1 + t) * size) + 1 of the smaller.
4. A first shingle of up to ``HOT`` sets gives candidate pairs, whose overlaps are counted fragment by fragment and summed.
5. Sets of hotter first shingles (large groups of near copies, frequent lines) are never paired row by row: shingles that
   meet in a set form a cluster, and its sets are banded by length. All sets of a band are first compared with a few
   pivots; those that link are connected already and need not meet again. What is left is dealt into blocks, of one such component
   or of several small ones, and two blocks meet only if their bands allow a link, they share a hot first shingle and they are not
   parts of one component. A task counts the overlaps of two blocks as sums of matrix products over
   fragments and returns a spanning forest of the links it finds.

The number of fragments follows from the bytes of the texts, so that a fragment fits a task at any size of the input.

Defined results: null and empty texts have 0 shingles and are their own component; rows without id are counted and
come back with a null doc_id; repeated rows come back each; equal sets are one node; very long texts are read whole; empty
tables give empty results; of the input only id and text are read, so other columns may have any name. Shingles and sets are
compared by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from layoutpilot.llm.common import discard, n_partitions, table, text_bytes, written
from layoutpilot.llm.components import connected_components
from layoutpilot.llm.textbytes import FOLDED, mix, text_blocks, word_hashes

#: Fragments in which the overlaps of candidate pairs are counted.
PARTS = 4
#: The longest segment that is sent as one.
LONGEST = 60_000
#: A first shingle of more sets than this is hot: its sets are compared in blocks of BLOCK sets, or of SHINGLES shingles.
HOT, BLOCK, SHINGLES = 64, 512, 4_000_000
#: Pivots of a band; parts in which the hot first shingles of a set are gathered.
PIVOTS, SALTS = 16, 16
#: Bytes of hashes that a fragment should hold, for each byte of text, and what a task gathers for each fragment before it sends.
FRAGMENT, PER_BYTE, SEND = 64 << 20, 2.5, 4096
#: Columns of a block's matrix at a time (BLOCK rows of four bytes: 32 MB).
COLUMNS = 16_384
_U = np.uint64
_SOLID = np.ones(256, bool)
_SOLID[[9, 10, 11, 12, 13, 32]] = False


def shingle_sets(data: np.ndarray, bounds: np.ndarray, size: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    w, starts = word_hashes(_SOLID, FOLDED, data, bounds)
    at = np.searchsorted(starts, bounds)
    n = len(w)
    rolled = np.zeros(n, _U)
    if n >= size:
        rolled = w[: n - size + 1].copy()
        for k in range(1, size):
            rolled = rolled * _U(0xD6E8FEB86659FD93) + w[k : n - size + 1 + k]
        rolled = mix(rolled)
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if b - a >= size:
            s = np.sort(rolled[a : b - size + 1])
            out.append(s[np.concatenate([[True], s[1:] != s[:-1]])])
        elif b > a:
            whole = b - a
            for x in w[a:b].tolist():
                whole = (whole * 0xA0761D6478BD642F + x) % (1 << 64)
            out.append(mix(np.array([whole], _U)))
        else:
            out.append(np.empty(0, _U))
    return out


_CUT = "bucket int, doc_id long, key long, n long, keys binary, sizes binary, counts binary, hashes binary"
_SHARED = "bucket int, doc_id long, key long, n long, keys binary, sizes binary, counts binary, hashes binary, freqs binary"


def _rows(schema: str, **cols) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    n = len(next(iter(cols.values())))
    fields = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(cols[c], kinds[k]) if c in cols else pa.nulls(n, kinds[k]) for c, k in fields], names=[c for c, _ in fields])


def _segments(fragments: int, keys: np.ndarray, lengths: np.ndarray, sets: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """One row for each fragment with the shingles that the sets (one of each key) have there."""
    _, first = np.unique(keys, return_index=True)
    first = first[lengths[first] > 0]
    if not len(first):
        return
    hashes = np.concatenate([sets[i] for i in first])
    bucket = ((hashes >> _U(32)) * _U(fragments) >> _U(32)).astype(np.int32)
    whose = np.repeat(np.arange(len(first), dtype=np.int32), lengths[first])
    order = np.argsort(bucket, kind="stable")
    bucket, whose, hashes = bucket[order], whose[order], hashes[order]
    new = np.concatenate([[True], (bucket[1:] != bucket[:-1]) | (whose[1:] != whose[:-1])])
    turn = np.flatnonzero(new)
    far = np.arange(len(new)) - turn[np.cumsum(new) - 1]
    turn = np.flatnonzero(new | (far % LONGEST == 0))  # counts are 16-bit: longer segments are cut
    counts = np.diff(np.append(turn, len(bucket))).astype(np.uint16)
    seg_bucket, seg = bucket[turn], first[whose[turn]]
    change = np.flatnonzero(np.concatenate([[True], seg_bucket[1:] != seg_bucket[:-1]]))
    stops = np.append(change[1:], len(turn))
    ends = np.append(turn, len(bucket))
    yield _rows(
        _CUT,
        bucket=seg_bucket[change],
        keys=[keys[seg[a:b]].tobytes() for a, b in zip(change, stops, strict=True)],
        sizes=[lengths[seg[a:b]].astype(np.uint32).tobytes() for a, b in zip(change, stops, strict=True)],
        counts=[counts[a:b].tobytes() for a, b in zip(change, stops, strict=True)],
        hashes=[hashes[ends[a] : ends[b]].tobytes() for a, b in zip(change, stops, strict=True)],
    )


def _cut(fragments: int, size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        held: list[tuple] = []
        full = min(FRAGMENT, fragments * SEND)

        def send() -> Iterator[pa.RecordBatch]:
            if held:
                yield from _segments(fragments, np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held]), [x for h in held for x in h[2]])
                held.clear()

        for batch in batches:
            ids = batch.column(0)
            for at, data, bounds in text_blocks(batch.column(1)):
                sets = shingle_sets(data, bounds, size)
                lengths = np.array([len(s) for s in sets], np.int64)
                keys = np.array([xxhash.xxh3_64_intdigest(s.tobytes()) for s in sets], _U).view(np.int64)
                home = (mix(np.arange(at, at + len(sets), dtype=_U) ^ keys.view(_U)) % _U(fragments)).astype(np.int32)
                yield _rows(_CUT, bucket=home, doc_id=ids.slice(at, len(sets)), key=keys, n=lengths)
                held.append((keys, lengths, sets))
                if 8 * sum(int(h[1].sum()) for h in held) >= full:
                    yield from send()
        yield from send()

    return run


def _joined(t: pa.Table, name: str, kind) -> np.ndarray:
    return np.frombuffer(b"".join(x.as_py() for x in t.column(name)), kind)


def _shared(groups: int):
    def run(t: pa.Table) -> pa.Table:
        import pyarrow.compute as pc

        docs = t.filter(pc.is_null(t.column("keys")))
        t = t.filter(pc.is_valid(t.column("keys")))
        empty = pa.nulls(docs.num_rows, pa.binary())
        schema = pa.schema([*[(c, docs.schema.field(c).type) for c in docs.column_names], ("freqs", pa.binary())])
        out = [docs.append_column("freqs", empty).cast(schema)]
        keys, sizes, counts = _joined(t, "keys", np.int64), _joined(t, "sizes", np.uint32), _joined(t, "counts", np.uint16)
        hashes = _joined(t, "hashes", _U)
        if len(keys):
            # one row for each set and hash, however many tasks sent the set
            keys, first, seg = np.unique(keys, return_index=True, return_inverse=True)
            sizes = sizes[first]
            seg = np.repeat(seg.astype(np.int32), counts)
            order = np.lexsort((seg, hashes))
            seg, hashes = seg[order], hashes[order]
            once = np.concatenate([[True], (hashes[1:] != hashes[:-1]) | (seg[1:] != seg[:-1])])
            seg, hashes = seg[once], hashes[once]
            turn = np.flatnonzero(np.concatenate([[True], hashes[1:] != hashes[:-1]]))
            freq = np.diff(np.append(turn, len(hashes)))
            freqs = np.repeat(freq, freq).astype(np.uint32)
            many = freqs > 1
            seg, hashes, freqs = seg[many], hashes[many], freqs[many]
            goal = (mix(keys[seg].view(_U)) % _U(groups)).astype(np.int32)
            order = np.lexsort((seg, goal))
            seg, hashes, freqs, goal = seg[order], hashes[order], freqs[order], goal[order]
            if len(seg):
                turn = np.flatnonzero(np.concatenate([[True], seg[1:] != seg[:-1]]))
                n_of = np.diff(np.append(turn, len(seg))).astype(np.uint32)
                change = np.flatnonzero(np.concatenate([[True], goal[turn][1:] != goal[turn][:-1]]))
                stops, ends = np.append(change[1:], len(turn)), np.append(turn, len(seg))
                spans = list(zip(change.tolist(), stops.tolist(), strict=True))
                rows = _rows(
                    _SHARED,
                    bucket=goal[turn][change],
                    keys=[keys[seg[turn[a:b]]].tobytes() for a, b in spans],
                    sizes=[sizes[seg[turn[a:b]]].tobytes() for a, b in spans],
                    counts=[n_of[a:b].tobytes() for a, b in spans],
                    hashes=[hashes[ends[a] : ends[b]].tobytes() for a, b in spans],
                    freqs=[freqs[ends[a] : ends[b]].tobytes() for a, b in spans],
                )
                out.append(pa.Table.from_batches([rows]).cast(schema))
        return pa.concat_tables(out)

    return run


def _survivors(percent: int):
    kind = pa.schema([("key", pa.int64()), ("n", pa.int64()), ("short", pa.int64()), ("first", pa.list_(pa.int64())), ("tokens", pa.list_(pa.int64()))])

    def run(t: pa.Table) -> pa.Table:
        keys, sizes, counts = _joined(t, "keys", np.int64), _joined(t, "sizes", np.uint32), _joined(t, "counts", np.uint32)
        hashes, freqs = _joined(t, "hashes", np.int64), _joined(t, "freqs", np.uint32)
        uniq, which = np.unique(keys, return_inverse=True)
        n = np.zeros(len(uniq), np.int64)
        n[which] = sizes
        have = np.bincount(which, weights=counts, minlength=len(uniq)).astype(np.int64)
        need = -(-n * percent // 100)
        alive = have >= need
        owner = np.repeat(which, counts)
        on = alive[owner]
        owner, hashes, freqs = owner[on], hashes[on], freqs[on]
        order = np.lexsort((hashes, freqs, owner))
        owner, hashes = owner[order], hashes[order]
        starts = np.searchsorted(owner, np.flatnonzero(alive))
        firsts, tokens = [], []
        for k, a in zip(np.flatnonzero(alive).tolist(), starts.tolist(), strict=True):
            own = hashes[a : a + have[k]]
            unshared = n[k] - have[k]
            firsts.append(own[: max(0, n[k] - need[k] + 1 - unshared)])
            tokens.append(np.sort(own))
        short = np.maximum(n - -(-n * 2 * percent // (100 + percent)) + 1 - (n - have), 0)
        return pa.Table.from_arrays([pa.array(uniq[alive]), pa.array(n[alive]), pa.array(short[alive]), pa.array(firsts, kind.field(3).type), pa.array(tokens, kind.field(4).type)], schema=kind)

    return run


def _linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) that link: overlaps per fragment, then summed per pair."""
    # one row per set and fragment, chosen by the top bits of a shingle
    where = lambda p: lambda x: F.pmod(F.shiftrightunsigned(x, 61), F.lit(PARTS)) == p
    slices = [F.struct(F.lit(p).alias("part"), F.filter("tokens", where(p)).alias("seg")) for p in range(PARTS)]
    cut = sets.select("key", "n", F.explode(F.array(*slices)).alias("s")).select("key", "n", "s.part", "s.seg")
    left = cut.select(F.col("key").alias("a"), F.col("n").alias("na"), "part", F.col("seg").alias("sa"))
    right = cut.select(F.col("key").alias("b"), F.col("n").alias("nb"), "part", F.col("seg").alias("sb"))
    overlap = pairs.join(left, "a").join(right, ["b", "part"]).select("a", "b", "na", "nb", F.size(F.array_intersect("sa", "sb")).alias("o"))
    summed = overlap.groupBy("a", "b", "na", "nb").agg(F.sum("o").alias("o"))
    return summed.where(100 * F.col("o") >= percent * (F.col("na") + F.col("nb") - F.col("o"))).select(F.col("a").alias("u"), F.col("b").alias("v"))


def _forest(linked: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges that connect what the matrix of links connects, as few as needed: each node to its component's first left node."""
    n, m = linked.shape
    a, b = np.arange(n), np.full(m, n)
    while True:
        b_new = np.minimum(b, np.where(linked, a[:, None], n).min(axis=0)) if n else b
        a_new = np.minimum(a, np.where(linked, b_new[None, :], n).min(axis=1)) if m else a
        if (a_new == a).all() and (b_new == b).all():
            break
        a, b = a_new, b_new
    in_a, in_b = linked.any(axis=1) & (a != np.arange(n)), b < n
    return np.concatenate([left[in_a], right[in_b]]), np.concatenate([left[a[in_a]], left[b[in_b]]])


def _blocks(percent: int):
    """Links between the sets of side 0 and side 1: overlaps are summed over fragments of the shingles present."""

    def run(t: pa.Table) -> pa.Table:
        side = t.column("side").to_numpy()
        keys, n = t.column("key").to_numpy(), t.column("n").to_numpy()
        tokens = t.column("tokens").combine_chunks()
        lengths, flat = tokens.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64), tokens.flatten().to_numpy()
        vocab, at = np.unique(flat, return_inverse=True)
        own = np.repeat(np.arange(len(keys)), lengths)
        left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        if not len(left) or not len(right):
            return pa.table({"u": pa.array([], pa.int64()), "v": pa.array([], pa.int64())})
        overlap = np.zeros((len(left), len(right)), np.float32)
        order = np.argsort(at, kind="stable")
        at, own = at[order], own[order]
        for first in range(0, len(vocab), COLUMNS):
            a, b = np.searchsorted(at, [first, first + COLUMNS])
            part = np.zeros((len(keys), min(COLUMNS, len(vocab) - first)), np.float32)
            part[own[a:b], at[a:b] - first] = 1
            overlap += part[left] @ part[right].T
        union = n[left][:, None] + n[right][None, :] - overlap
        u, v = _forest((100 * overlap >= percent * union) & (keys[left][:, None] != keys[right][None, :]), keys[left], keys[right])
        return pa.table({"u": u, "v": v})

    return run


def _parts(count, shingles):
    """Blocks for so many sets with so many shingles."""
    return F.ceil(F.greatest(count / BLOCK, shingles / SHINGLES)).cast("int")


def _pivot_links(placed: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links of the sets of wide bands with a few pivots of their own and the neighbouring bands, in block tasks."""
    sizes = placed.groupBy("cluster", "band").agg(_parts(F.count("*"), F.sum("n")).alias("parts")).where("parts > 1")
    order = F.struct(F.xxhash64("key", F.lit(3)).alias("h"), "key")
    wide = placed.join(sizes, ["cluster", "band"])
    pivots = wide.groupBy("cluster", "band", F.pmod(F.xxhash64("key", F.lit(5)), F.lit(PIVOTS)).alias("p")).agg(F.min(order)["key"].alias("key"))
    pivots = pivots.select("cluster", "key", F.explode(F.array(*[F.col("band") + d for d in (-1, 0, 1)])).alias("band"))
    left = wide.select("cluster", "band", F.pmod(F.xxhash64("key", F.lit(7)), F.col("parts")).cast("int").alias("i"), "key", F.lit(0).alias("side"))
    right = pivots.join(sizes, ["cluster", "band"]).select("cluster", "band", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("i"), "key", F.lit(1).alias("side"))
    rows = left.unionByName(right).join(sets.select("key", "n", "tokens"), "key")
    return rows.groupBy("cluster", "band", "i").applyInArrow(_blocks(percent), "u long, v long")


def _hot_links(hot: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links that connect the sets with a hot first shingle; ``hot`` has (token, key)."""
    hot = hot.withColumn("salt", F.pmod(F.xxhash64("token"), F.lit(SALTS)).cast("int"))
    head = hot.groupBy("key", "salt").agg(F.min("token").alias("head")).groupBy("key").agg(F.min("head").alias("head"))
    head = written(head, "ngram-heads")
    heads = head.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    joined = hot.join(heads, ["key", "salt"]).select(F.col("token").alias("u"), F.col("head").alias("v")).distinct()
    clusters = connected_components(joined, "ngram-hot")
    placed = head.join(clusters, head["head"] == clusters["node"], "left").select("key", F.coalesce("component", "head").alias("cluster"))
    band = F.floor(F.log("n") / F.log(F.lit(100.0 / percent)) + F.lit(1e-9)).cast("int")
    placed = written(placed.join(sets.select("key", "n", band.alias("band")), "key"), "ngram-placed")
    # what links with a pivot is connected already: such sets need not meet each other again
    stars = written(_pivot_links(placed, sets, percent), "ngram-stars")
    near = connected_components(stars, "ngram-near").select(F.col("node").alias("key"), "component")
    named = placed.join(near, "key", "left").withColumn("component", F.coalesce("component", "key"))
    per = named.groupBy("cluster", "band", "component").agg(F.count("*").alias("c"), F.sum("n").alias("s"))
    per = per.withColumn("own", (F.col("c") >= BLOCK // 2) | (F.col("s") >= SHINGLES // 2))
    large = per.where("own").select("cluster", "band", "component", _parts(F.col("c"), F.col("s")).alias("own_parts"))
    pool = per.where("not own").groupBy("cluster", "band").agg(_parts(F.sum("c"), F.sum("s")).alias("pool_parts"))
    dealt = named.join(large, ["cluster", "band", "component"], "left").join(pool, ["cluster", "band"], "left")
    # a block holds sets of one component (tag), or whole components of a pool
    spot = F.when(F.col("own_parts").isNotNull(), F.pmod(F.xxhash64("key", F.lit(9)), F.col("own_parts"))).otherwise(F.pmod(F.xxhash64("component", F.lit(9)), F.col("pool_parts")))
    tag = F.when(F.col("own_parts").isNotNull(), F.col("component"))
    dealt = written(dealt.select("key", "cluster", "band", tag.alias("tag"), F.concat_ws(":", tag.cast("string"), spot.cast("string")).alias("block")), "ngram-dealt")
    # two blocks meet if their bands allow a link, they share a hot first shingle and are not parts of one component
    held = hot.select("key", "token").join(dealt, "key").select("token", "cluster", "band", "tag", "block").distinct()
    left = held.select("token", "cluster", F.col("band").alias("low"), F.col("tag").alias("tag0"), F.col("block").alias("i"), F.explode(F.array("band", F.col("band") + 1)).alias("high"))
    right = held.select("token", F.col("band").alias("high"), F.col("tag").alias("tag1"), F.col("block").alias("j"))
    apart = F.col("tag0").isNull() | F.col("tag1").isNull() | (F.col("tag0") != F.col("tag1"))
    once = (F.col("low") < F.col("high")) | (F.col("i") <= F.col("j"))
    tasks = written(left.join(right, ["token", "high"]).where(apart & once).select("cluster", "low", "high", "i", "j").distinct(), "ngram-tasks")
    members = dealt.select("key", "cluster", "band", "block")
    side0 = tasks.withColumn("side", F.lit(0)).join(members.select("key", "cluster", F.col("band").alias("low"), F.col("block").alias("i")), ["cluster", "low", "i"])
    side1 = tasks.withColumn("side", F.lit(1)).join(members.select("key", "cluster", F.col("band").alias("high"), F.col("block").alias("j")), ["cluster", "high", "j"])
    rows = side0.unionByName(side1).join(sets.select("key", "n", "tokens"), "key")
    return stars.union(rows.groupBy("cluster", "low", "high", "i", "j").applyInArrow(_blocks(percent), "u long, v long"))


def near_components(sets: DataFrame, percent: int) -> DataFrame:
    """(node, component) among the surviving sets (key, n, short, first, tokens)."""
    firsts = sets.select("key", "n", "short", F.posexplode("first").alias("place", "token"))
    counts = firsts.groupBy("token").agg(F.count("*").alias("c")).where("c > 1")
    firsts = written(firsts.join(counts, "token").select("token", "key", "n", "c", (F.col("place") < F.col("short")).alias("brief")), "ngram-firsts")
    cold = firsts.where(F.col("c") <= HOT)
    small = cold.where("brief").select("token", F.col("key").alias("a"), F.col("n").alias("na"))
    large = cold.select("token", F.col("key").alias("b"), F.col("n").alias("nb"))
    ordered = (F.col("na") < F.col("nb")) | ((F.col("na") == F.col("nb")) & (F.col("a") < F.col("b")))
    pairs = small.join(large, "token").where(ordered & (100 * F.col("na") >= percent * F.col("nb"))).select("a", "b").distinct()
    links = written(_linked(pairs, sets, percent), "ngram-links").union(_hot_links(firsts.where(F.col("c") > HOT).select("token", "key"), sets, percent))
    return connected_components(links)


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 75) -> DataFrame:
    """doc_id, n_shingles and component_id for every row of ``docs``."""
    fragments = max(n_partitions(docs.sparkSession), int(PER_BYTE * text_bytes(docs, text_col) / FRAGMENT) + 1)
    cut = docs.select(docs[id_col].cast("long"), docs[text_col].cast("string")).mapInArrow(_cut(fragments, size), _CUT)
    kept = written(cut.repartitionById(fragments, F.col("bucket")).groupBy("bucket").applyInArrow(_shared(fragments), _SHARED), "ngram-shared")
    rows = kept.where("keys is null").select("doc_id", "key", "n")
    dealt = kept.where("keys is not null").repartitionById(fragments, F.col("bucket"))
    sets = written(dealt.groupBy("bucket").applyInArrow(_survivors(percent), "key long, n long, short long, first array<long>, tokens array<long>"), "ngram-sets")
    found = written(near_components(sets, percent), "ngram-found")
    discard(sets)
    reps = rows.where("n > 0").groupBy("key").agg(F.min("doc_id").alias("rep"))
    comps = reps.join(found.withColumnRenamed("node", "key"), "key", "left").select("key", "rep", F.coalesce("component", "key").alias("comp"))
    comps = written(comps, "ngram-members")
    discard(found)
    # written as well, so that both sides of the join are dealt out for it and a large component can be split
    least = written(comps.groupBy("comp").agg(F.min("rep").alias("component_id")), "ngram-least")
    named = comps.join(least, "comp").select(F.col("key").alias("k"), "component_id")
    out = rows.join(named, (F.col("key") == F.col("k")) & (F.col("n") > 0), "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The document with the smallest id of every component; of rows that repeat its id, one. Rows without id stay."""
    found = jaccard_components(docs, id_col, text_col, **how)
    stay = written(found.where("doc_id = component_id").select(F.col("doc_id").alias("__stay")).distinct(), "ngram-stay")
    kept = docs.join(stay, docs[id_col].cast("long") == F.col("__stay"), "left_semi").dropDuplicates([id_col])
    return kept.unionByName(docs.where(docs[id_col].isNull()))


def op2(spark, sf_dir):
    return jaccard_components(table(spark, sf_dir, "documents"))
