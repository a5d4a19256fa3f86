"""SimHash near-duplicates by covering locality-sensitive hashing.

Bit positions are labelled with the points of a projective space over a prime field. Every
hyperplane gives one mask that blanks the bits on it. Any ``radius`` points lie on a common
hyperplane, so two fingerprints within the radius agree under at least one mask: no pair is missed.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import cut, discard, shuffle_partitions
from scanspark.llm.bpe import _Cache
from scanspark.llm.common import claim, fresh, keeps, map_rows, map_stream, parts_of, row_key, space_words, texts
from scanspark.llm.components import components
from scanspark.llm.winnow import _mix, gram_hashes

SEED = 42
BITS = 64
_WORD_HASH = _Cache(xxhash.xxh64_intdigest, 100_000)
keeps("simhash", _WORD_HASH.clear)


def fingerprint(text: str, shingle: int = 3) -> int:
    """Majority bits of the XXH64 values of the word shingles of ASCII-lower-cased text; 0 for no words."""
    words = space_words(text.encode().lower())
    if not words:
        return 0
    grams = [b" ".join(words)] if len(words) < shingle else map(b" ".join, zip(*(words[i:] for i in range(shingle))))
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(g, SEED) for g in grams], dtype="<u8")
    ones = np.zeros(BITS, dtype=np.int64)
    for start in range(0, len(hashes), 65536):
        part = hashes[start : start + 65536]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """(doc_id, fp long): one row per row; the 64 bits are stored as a signed long."""

    def make():
        claim("simhash")

        def work(c: dict) -> dict:
            fps = np.array([fingerprint(t, shingle) for t in texts(c["text"])], dtype=np.uint64)
            return {"doc_id": c["doc_id"], "fp": fps.view(np.int64)}

        return work

    return map_rows(docs.select(F.col("doc_id").cast("long"), "text"), make, "doc_id long, fp long")


def covering_masks(radius: int = 2, prime: int = 3, bits: int = BITS) -> list[int]:
    """Masks (kept bits) such that any ``radius`` positions are blank together in at least one."""
    dim = radius + 1
    points = [v for v in product(range(prime), repeat=dim) if any(v) and next(x for x in v if x) == 1]
    label = [points[i % len(points)] for i in range(bits)]
    masks = []
    for plane in points:
        kept = sum(1 << i for i in range(bits) if sum(a * b for a, b in zip(label[i], plane)) % prime)
        masks.append(kept)
    return masks


def link_run(values: np.ndarray, radius: int, free: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links of distinct sorted uint64 values that agree outside the ``free`` bits."""
    n = len(values)
    if n <= 512 or radius != 2:
        a, b = [], []
        for i in range(n - 1):
            near = np.flatnonzero(np.bitwise_count(values[i + 1 :] ^ values[i]) <= radius)
            a.append(np.full(len(near), i))
            b.append(near + i + 1)
        left, right = np.concatenate(a), np.concatenate(b)
    else:
        single = [1 << i for i in range(BITS) if free >> i & 1]
        deltas = single + [x | y for k, x in enumerate(single) for y in single[k + 1 :]]
        a, b = [], []
        for d in deltas:
            to = values ^ np.uint64(d)
            at = np.minimum(np.searchsorted(values, to), n - 1)
            ok = np.flatnonzero((values[at] == to) & (values < to))
            a.append(ok)
            b.append(at[ok])
        left, right = np.concatenate(a), np.concatenate(b)
    if not len(left):
        return values[:0], values[:0]
    root = np.arange(n)
    while True:
        least = np.minimum(root[left], root[right])
        new = root.copy()
        np.minimum.at(new, left, least)
        np.minimum.at(new, right, least)
        new = np.minimum(new, new[new])
        if np.array_equal(new, root):
            break
        root = new
    moved = np.flatnonzero(root != np.arange(n))
    return values[moved], values[root[moved]]


def links(distinct: DataFrame, radius: int = 2, prime: int = 3) -> DataFrame:
    """Links (u, v) that span every group of fingerprints joined by steps of at most ``radius`` bits.

    ``distinct``: column fp, without repeats. One row per mask and fingerprint is dealt by its kept
    bits; a bucket holds at most 2^(blank bits) rows whatever the size of a group of copies. Within a
    bucket only spanning links leave the task, never all pairs.
    """
    masks = covering_masks(radius, prime)
    blank = [((1 << BITS) - 1) ^ m for m in masks]
    signed = [m - (1 << BITS) if m >> (BITS - 1) else m for m in masks]
    keyed = F.array(*[F.struct(F.lit(i).cast("int").alias("mask"), F.col("fp").bitwiseAND(F.lit(m)).alias("part")) for i, m in enumerate(signed)])
    rows = distinct.select("fp", F.explode(keyed).alias("k")).select("fp", "k.mask", "k.part")
    rows = rows.repartition(shuffle_partitions(distinct.sparkSession), "mask", "part").sortWithinPartitions("mask", "part", "fp")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        rest = None
        for batch in _with_end(batches):
            if batch is not None:
                now = tuple(np.asarray(batch.column(i)) for i in range(3))
                rest = now if rest is None else tuple(np.concatenate(x) for x in zip(rest, now))
            if rest is None or not len(rest[0]):
                continue
            fp, mask, part = rest
            starts = np.flatnonzero(np.concatenate([[True], (mask[1:] != mask[:-1]) | (part[1:] != part[:-1])]))
            ends = np.concatenate([starts[1:], [len(fp)]])
            last = len(starts) if batch is None else len(starts) - 1
            us, vs = [], []
            for k in np.flatnonzero(ends[:last] - starts[:last] > 1):
                run_values = np.sort(fp[starts[k] : ends[k]].view(np.uint64))
                u, v = link_run(run_values, radius, blank[mask[starts[k]]])
                us.append(u)
                vs.append(v)
            rest = tuple(x[starts[last] :] for x in rest) if last < len(starts) else None
            if us:
                yield {"u": np.concatenate(us).view(np.int64), "v": np.concatenate(vs).view(np.int64)}

    return map_stream(rows, run, "u long, v long").distinct()


def _with_end(items: Iterator) -> Iterator:
    yield from items
    yield None


def near_groups(docs: DataFrame, shingle: int = 3, radius: int = 2, prime: int = 3) -> DataFrame:
    """(doc_id, fp, component_id) per row of ``docs``.

    component_id is the least doc_id reachable over links of at most ``radius`` bits, own id included.
    Null and empty texts have fingerprint 0 and link like any other; equal rows repeat; null ids keep
    their row and never become a component's id unless all ids are null; an empty table gives no rows.
    """
    fps = cut(fingerprints(docs, shingle))
    distinct = fps.groupBy("fp").agg(F.min("doc_id").alias("least"))
    joined = components(links(distinct.select("fp"), radius, prime))
    rooted = distinct.join(joined.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    rooted = cut(rooted)
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    return fps.join(rooted.select("fp", "root").join(named, "root").select("fp", "component_id"), "fp").select("doc_id", "fp", "component_id")


#: Near copies: two texts whose sets of SHINGLE-word grams have a Jaccard likeness of LIKE[0] / LIKE[1] or more.
SHINGLE, LIKE = 5, (4, 5)
#: Grams that many documents share go last in the prefix order: counted on one document in COMMON_ONE_IN. Any order
#: that is the same for all documents finds the same pairs, so these decide speed only.
COMMON_ONE_IN, COMMON_LEAST, COMMON_MOST = 16, 4, 1 << 18
#: Slots of the gram counts that rule out pairs before their texts are read: by the size of a set, powers of four apart.
SLOTS = (256, 1024, 4096, 16_384)
#: Texts up to which the wanted ones are picked by a broadcast of their keys; beyond, by a shuffled join.
BROADCAST_KEYS = 1 << 19
#: Rounds before all pairs that are left: every member of a bucket is compared with one of them (0), or with the next
#: few of a shuffled order (more). They join large groups by links in number like their members.
ROUNDS = (0, 8, 8)


def word_grams(text: str) -> np.ndarray:
    """Sorted distinct hashes of the 5-word grams of ASCII-lower-cased text; none for fewer words."""
    words = space_words(text.encode().lower())
    if len(words) < SHINGLE:
        return np.zeros(0, np.uint64)
    return np.unique(gram_hashes(np.array(list(map(_WORD_HASH.__getitem__, words)), dtype="<u8"), SHINGLE))


def set_key(grams: np.ndarray) -> int:
    """Hash of a set of grams."""
    return int(_mix(grams ^ np.uint64(0x9E3779B97F4A7C15)).sum(dtype=np.uint64).view(np.int64))


def prefix(grams: np.ndarray, common: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """The first n - ceil(4n/5) + 1 grams in the order (rank among the common grams, hash).

    Sets with a likeness of 4/5 share at least 4/5 of each, so their first shared gram is in both prefixes.
    """
    size = len(grams) - -(-LIKE[0] * len(grams) // LIKE[1]) + 1
    if len(common):
        at = np.minimum(np.searchsorted(common, grams), len(common) - 1)
        place = np.where(common[at] == grams, rank[at], -1)
        grams = grams[np.argsort(place, kind="stable")]
    return grams[:size]


def slot_counts(grams: np.ndarray) -> bytes:
    """Grams by their low bits, one byte a slot, four grams a slot at most on average but for the largest sets."""
    slots = next((x for x in SLOTS if len(grams) <= 4 * x), SLOTS[-1])
    return np.minimum(np.bincount((grams % np.uint64(slots)).astype(np.int64), minlength=slots), 255).astype(np.uint8).tobytes()


def least_difference(u: list[bytes], v: list[bytes]) -> np.ndarray:
    """What the sets of each pair differ in at least, by their slot counts; counts of more slots are folded to the fewer."""
    out = np.zeros(len(u), np.int64)
    shapes = np.array([(len(a), len(b)) for a, b in zip(u, v)]).reshape(-1, 2)
    for wide_u, wide_v in np.unique(shapes, axis=0).tolist():
        at = np.flatnonzero((shapes == (wide_u, wide_v)).all(axis=1))
        slots = min(wide_u, wide_v)
        a, b = (np.minimum(np.frombuffer(b"".join([x[i] for i in at]), np.uint8).reshape(len(at), -1, slots).sum(axis=1, dtype=np.int32), 255) for x in (u, v))
        out[at] = np.abs(a - b).sum(axis=1)
    return out


def _signed(values: np.ndarray) -> np.ndarray:
    return values.view(np.int64)


def common_grams(docs: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Sorted grams of many documents with their ranks, rarest first; at most COMMON_MOST."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("simhash")
        for part in parts_of(batches):
            yield {"gram": _signed(np.concatenate([word_grams(t) for t in texts(part.column("text"))]))}

    sample = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(COMMON_ONE_IN)) == 0).select("text")
    counts = map_stream(sample, run, "gram long").groupBy("gram").count().where(F.col("count") >= COMMON_LEAST)
    top = counts.orderBy(F.desc("count"), "gram").limit(COMMON_MOST).select("gram").toArrow().column("gram").to_numpy()
    grams = np.ascontiguousarray(top).view(np.uint64)
    order = np.argsort(grams)
    return grams[order], (len(grams) - 1 - order).astype(np.int64)


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[list[np.ndarray]]:
    """Columns of batches that end with whole runs of the first column, which is sorted."""
    rest = None
    for batch in _with_end(batches):
        if batch is not None:
            now = [np.asarray(batch.column(i)) for i in range(batch.num_columns)]
            rest = now if rest is None else [np.concatenate(x) for x in zip(rest, now)]
        if rest is None or not len(rest[0]):
            continue
        stop = len(rest[0]) if batch is None else int(np.flatnonzero(np.concatenate([[True], rest[0][1:] != rest[0][:-1]]))[-1])
        if stop:
            yield [x[:stop] for x in rest]
            rest = [x[stop:] for x in rest]


def has_partner(gram: np.ndarray, place: np.ndarray, root: np.ndarray | None = None, reach: int = 32) -> np.ndarray:
    """Whether a row, in order of gram and size, may have a partner of the likeness (and of another root) at this gram.

    Looks ``reach`` rows ahead; where sizes are still alike beyond that, both rows stay.
    """
    n, left = place >> 32, (place >> 32) - (place & 0xFFFFFFFF)
    keep = np.zeros(len(gram), bool)
    at = np.arange(len(gram))
    for step in range(1, reach + 2):
        at = at[at + step < len(gram)]
        at = at[(gram[at] == gram[at + step]) & (LIKE[1] * n[at] >= LIKE[0] * n[at + step])]
        if not len(at):
            break
        ok = np.ones(len(at), bool)
        if step <= reach:
            ok = sum(LIKE) * np.minimum(left[at], left[at + step]) >= LIKE[0] * (n[at] + n[at + step])
            if root is not None:
                ok &= root[at] != root[at + step]
        keep[at[ok]] = True
        keep[at[ok] + step] = True
    return keep


def shared_grams(nodes: DataFrame) -> DataFrame:
    """(gram, key, place) of prefix grams at which two sets may reach the likeness; place is size << 32 | position."""
    rows = nodes.select("key", "size", F.posexplode("prefix").alias("at", "gram"))
    rows = rows.select("gram", "key", F.shiftleft(F.col("size").cast("long"), 32).bitwiseOR(F.col("at").cast("long")).alias("place"))
    rows = rows.repartition(shuffle_partitions(nodes.sparkSession), "gram").sortWithinPartitions("gram", "place")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for gram, key, place in _runs(batches):
            keep = has_partner(gram, place)
            yield {"gram": gram[keep], "key": key[keep], "place": place[keep]}

    return map_stream(rows, run, "gram long, key long, place long")


def unjoined(shared: DataFrame, rooted: DataFrame) -> DataFrame:
    """The rows of ``shared`` that may have a partner of another root; ``rooted``: (key, root)."""
    rows = shared.join(rooted, "key").select("gram", "key", "place", "root")
    rows = rows.repartition(shuffle_partitions(shared.sparkSession), "gram").sortWithinPartitions("gram", "place")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for gram, key, place, root in _runs(batches):
            keep = has_partner(gram, place, root)
            yield {"gram": gram[keep], "key": key[keep], "place": place[keep]}

    return map_stream(rows, run, "gram long, key long, place long")


def run_pairs(key: np.ndarray, place: np.ndarray, root: np.ndarray, seed: int, reach: int | None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of one run (same gram) that may reach the likeness and are not yet of one root.

    ``reach`` 0: those of the member that the seed picks; more: of each member with as many that follow it in the seed's
    order, round and round; None: all, each of which has a member outside the largest root. Sizes must be alike, and
    what follows the shared gram long enough, which holds at the first gram that a pair shares.
    """
    if (root == root[0]).all():
        return
    n, at = place >> 32, place & 0xFFFFFFFF

    def fit(i, j) -> np.ndarray:
        return (root[i] != root[j]) & (sum(LIKE) * np.minimum(n[i] - at[i], n[j] - at[j]) >= LIKE[0] * (n[i] + n[j]))

    if reach is None:
        values, counts = np.unique(root, return_counts=True)
        done = np.zeros(len(key), bool)
        for i in np.flatnonzero(root != values[np.argmax(counts)]).tolist():
            done[i] = True
            j = np.flatnonzero(~done & fit(i, np.arange(len(key))))
            if len(j):
                yield np.minimum(key[i], key[j]), np.maximum(key[i], key[j])
        return
    order = np.argsort(_mix(key.view(np.uint64) ^ np.uint64(0x9E3779B97F4A7C15 * (seed + 1) % (1 << 64))))
    for step in range(1, reach + 1) if reach else (0,):
        i, j = (order, np.roll(order, -step)) if step else (order[:1].repeat(len(order)), order)
        ok = fit(i, j)
        if ok.any():
            i, j = i[ok], j[ok]
            yield np.minimum(key[i], key[j]), np.maximum(key[i], key[j])


def candidate_pairs(shared: DataFrame, rooted: DataFrame, seed: int, reach: int | None) -> DataFrame:
    """Distinct (u, v) of keys that share a prefix gram and have different roots; ``rooted``: (key, root)."""
    rows = shared.join(rooted, "key").select("gram", "key", "place", "root")
    rows = rows.repartition(shuffle_partitions(shared.sparkSession), "gram").sortWithinPartitions("gram", "key")

    def once(us: list, vs: list) -> dict:
        pairs = np.unique(np.stack([np.concatenate(us), np.concatenate(vs)]), axis=1)
        return {"u": pairs[0], "v": pairs[1]}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        us, vs, held = [], [], 0
        for gram, key, place, root in _runs(batches):
            starts = np.flatnonzero(np.concatenate([[True], gram[1:] != gram[:-1]]))
            ends = np.concatenate([starts[1:], [len(gram)]])
            for k in np.flatnonzero(ends - starts > 1):
                span = slice(starts[k], ends[k])
                for u, v in run_pairs(key[span], place[span], root[span], seed, reach):
                    us.append(u)
                    vs.append(v)
                    held += len(u)
                    if held > 1 << 18:
                        yield once(us, vs)
                        us, vs, held = [], [], 0
        if us:
            yield once(us, vs)

    return map_stream(rows, run, "u long, v long").distinct()


def possible_pairs(pairs: DataFrame, wanted: DataFrame) -> DataFrame:
    """The (u, v) of ``pairs`` whose slot counts allow the likeness: sets of 4/5 differ in at most 1/9 of their sizes' sum."""
    for end in ("v", "u"):
        pairs = pairs.join(wanted.select(F.col("key").alias(end), F.col("size").alias(f"{end}_size"), F.col("counts").alias(f"{end}_counts")), end)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for b in parts_of(batches):
            differ = least_difference(b.column("u_counts").to_pylist(), b.column("v_counts").to_pylist())
            sizes = np.asarray(b.column("u_size")).astype(np.int64) + np.asarray(b.column("v_size"))
            ok = sum(LIKE) * differ <= (LIKE[1] - LIKE[0]) * sizes
            yield {"u": np.asarray(b.column("u"))[ok], "v": np.asarray(b.column("v"))[ok]}

    return map_stream(pairs.select("u", "v", "u_size", "v_size", "u_counts", "v_counts"), run, "u long, v long")


def like_pairs(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The (u, v) of ``pairs`` whose gram sets have the likeness, by their exact overlap."""
    for end in ("v", "u"):
        pairs = pairs.join(sets.select(F.col("key").alias(end), F.col("grams").alias(f"{end}_grams")), end)
    both = F.size(F.array_intersect("u_grams", "v_grams"))
    return pairs.where(sum(LIKE) * both >= LIKE[0] * (F.size("u_grams") + F.size("v_grams"))).select("u", "v")


def summaries(rows: DataFrame) -> DataFrame:
    """(row, doc_id, fp, key, size, counts, prefix) per row of (row, doc_id, text); key, counts and prefix are null for texts under five words."""
    shared = rows.sparkSession.sparkContext.broadcast(common_grams(rows))

    def make():
        claim("simhash")
        common, rank = shared.value

        def work(c: dict) -> dict:
            out = {"row": c["row"], "doc_id": c["doc_id"], "fp": [], "key": [], "size": [], "counts": [], "prefix": []}
            for t in texts(c["text"]):
                grams = word_grams(t)
                out["fp"].append(fingerprint(t))
                out["key"].append(set_key(grams) if len(grams) else None)
                out["size"].append(len(grams))
                out["counts"].append(slot_counts(grams) if len(grams) else None)
                out["prefix"].append(_signed(prefix(grams, common, rank)) if len(grams) else None)
            out["fp"] = np.array(out["fp"], dtype=np.uint64).view(np.int64)
            return out

        return work

    return map_rows(rows, make, "row long, doc_id long, fp long, key long, size int, counts binary, prefix array<long>")


def gram_sets(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """(key, grams) of the rows (row, text) that ``wanted`` (row) names: texts that no pair needs do not leave their scan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        claim("simhash")
        for part in parts_of(batches):
            found = [word_grams(t) for t in texts(part.column("text"))]
            yield {"key": [set_key(g) for g in found], "grams": [_signed(g) for g in found]}

    picked = F.broadcast(wanted) if wanted.count() <= BROADCAST_KEYS else wanted
    return map_stream(rows.join(picked, "row", "left_semi").select("text"), run, "key long, grams array<long>")


def copy_roots(rows: DataFrame, made: DataFrame, start: DataFrame) -> DataFrame:
    """(node, root) of the links ``start`` (u, v: rows) together with all pairs of likeness 4/5 or more.

    Equal sets are one node. Prefix grams give every pair that can reach the likeness; each is compared by its whole
    sets, once, unless its members are already joined. Rounds of few comparisons a member join large groups first, whose
    pairs would grow with their square. ``made``: the summaries of ``rows``.
    """
    nodes = cut(made.where("key is not null").groupBy("key", "size").agg(F.min("row").alias("least"), F.first("counts").alias("counts"), F.first("prefix").alias("prefix")))
    same = made.join(nodes.select("key", "least"), "key").where("row <> least").select(F.col("row").alias("u"), F.col("least").alias("v"))
    every = cut(shared_grams(nodes))
    roots = cut(components(start.unionByName(same)))

    def rooted(keys: DataFrame) -> DataFrame:
        return keys.join(roots.withColumnRenamed("node", "least"), "least", "left").select("key", F.coalesce("root", "least").alias("root"))

    shared = cut(unjoined(every, rooted(nodes.select("key", "least"))))
    wanted = cut(nodes.select("key", "least", "size", "counts").join(shared.select("key").distinct(), "key"))
    discard(every, nodes)
    compared: list[DataFrame] = []
    for seed, reach in enumerate([*ROUNDS, None]):
        found = possible_pairs(candidate_pairs(shared, rooted(wanted), seed, reach), wanted)
        for earlier in compared:
            found = found.join(earlier, ["u", "v"], "left_anti")
        pairs = cut(found)
        ends = wanted.join(pairs.select(F.explode(F.array("u", "v")).alias("key")).distinct(), "key")
        sets = cut(gram_sets(rows, cut(ends.select(F.col("least").alias("row")))))
        found = like_pairs(pairs, sets)
        for end in ("u", "v"):
            found = found.join(wanted.select(F.col("key").alias(end), F.col("least").alias(f"{end}_row")), end)
        found = found.select(F.col("u_row").alias("u"), F.col("v_row").alias("v"))
        now = cut(components(found.unionByName(roots.select(F.col("node").alias("u"), F.col("root").alias("v")))))
        discard(roots, sets)
        roots = now
        compared.append(pairs)
    discard(shared, wanted, *compared)
    return roots


def representatives(docs: DataFrame, radius: int = 2) -> DataFrame:
    """Rows of ``docs`` that stay when each group of near-duplicates keeps its least doc_id; rows with null ids stay.

    Links are those of ``near_groups`` and the pairs of texts whose 5-word grams have a Jaccard likeness of .8 or more.
    A document is an id with its text: rows that repeat both are one document, rows that repeat only the id are judged
    apart. Null and empty texts are copies of each other; an empty table gives no rows. All columns, also ones named like
    the operator's own, pass through unchanged.
    """
    row = row_key(docs, "doc_id", "text")
    rows = docs.select(row.alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null")
    made = cut(summaries(rows))
    distinct = cut(made.groupBy("fp").agg(F.min("row").alias("least")))
    same = made.join(distinct, "fp").where("row <> least").select(F.col("row").alias("u"), F.col("least").alias("v"))
    near = links(distinct.select("fp"), radius)
    for end in ("u", "v"):
        near = near.join(distinct.select(F.col("fp").alias(end), F.col("least").alias(f"{end}_row")), end)
    near = near.select(F.col("u_row").alias("u"), F.col("v_row").alias("v"))
    roots = copy_roots(rows, made, same.unionByName(near))
    members = roots.join(made.select(F.col("row").alias("node"), "doc_id").distinct(), "node")
    stays = members.groupBy("root").agg(F.min(F.struct("doc_id", "node")).alias("first")).select("root", F.col("first.node").alias("stays"))
    gone = fresh("gone", docs.columns)
    drop = cut(members.join(stays, "root").where("node <> stays").select(F.col("node").alias(gone)))
    discard(made, distinct, roots)
    return docs.join(drop, docs["doc_id"].isNotNull() & (row == F.col(gone)), "left_anti")


def query(docs: DataFrame) -> DataFrame:
    groups = near_groups(docs)
    return groups.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
