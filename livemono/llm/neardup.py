"""MinHash near-dedup by an LSH forest.

A text's set is its distinct 5-word shingles, lower-cased A-Z, as 64-bit hashes. Equal sets are
one class, found by a digest, with its least doc_id as representative. A representative has 64
MinHash values; tree t of the forest orders all representatives by the values from place 4 t on,
round the end. Representatives that agree on the first DEPTHS[0] values of a tree share a region
of it. A region of more than `region` of them goes on to the next depth, 4, 8, then 16 values,
in that region alone; one still larger at the last depth holds nearly equal sets and is dealt to
salted parts, differently in every tree, whose first members are dealt again until one part
holds them.

Each region is read in the tree's order. There the neighbours of a row are those with the longest
common prefix, so candidates are a row's next `near` neighbours on either side, or the whole region
where it has at most `small` members, if they agree in at least half of all 64 values (64 bytes of
them travel along). Candidates are confirmed on full sets, in rounds: each document's best
candidate; then the best between documents not yet connected; then all that are left between such.

A wide region, one of more than `small` members at the first depth, however deep its rows have gone,
is then worked whole: members outside its largest component against all members, tile by tile.
Tiles are tasks of bounded size. A first pass over the 64 bytes finds the members that agree with
one of another component; a second one counts exact intersections of full sets of these, by matrix
products for shingles that many share and by posting lists for the others, and hands on a star for
each component that its links form. Nothing is left out by a region's size; only pairs that are
connected already are skipped, and a pair's rows never leave a task.

A pair at a similarity of 0.75 shares a region of the first depth in at least one of 16 trees
with probability 1 - 2e-6, and passes the 64 bytes with 1 - 2e-6. Work in a wide region is its
members outside the largest component times all its members, at 10 to 200 ns each.

Defined results: a null or empty text, or one of white space, has no set: n_shingles 0, linked
with nothing. Under five words the whole sequence is the one shingle. Equal doc_ids are one
document with the union of the rows' links. A null doc_id counts as larger than all others: null-id
rows of one text are one document, whose number is a digest of the text from NULL_IDS on; kept is
never null. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm.common import lean, stored, table, text_of
from livemono.llm.components import components, local_roots
from livemono.llm.textkit import LOWER, Words, constants, mix, text_slices, window_hashes

SHINGLE, PERCENT = 5, 75
HASHES, TREES, STEP = 64, 16, 4
DEPTHS = (2, 4, 8, 16)
AGREE = 32
BROADCAST_KEYS, BROADCAST_ROWS = 100_000, 1_000_000
NULL_IDS = 1 << 62
A = constants(HASHES, 11)


@dataclass(frozen=True)
class Limits:
    """Sizes that steer the work; classes do not depend on them."""

    #: Members of a region that gives all its pairs, and neighbours on either side that a member of a wider one gives.
    small: int = 24
    near: int = 4
    #: Members with which a region goes on to the next depth, and of a salted part at the last.
    region: int = 400
    #: Least and most members of a side of a tile (between them a third of the region), and shingles of a side.
    block: tuple[int, int] = (512, 2048)
    weight: int = 1_000_000


def tree_turns() -> np.ndarray:
    return (np.arange(TREES)[:, None] * STEP + np.arange(max(DEPTHS))) % HASHES


def shingle_sets(data: np.ndarray, off: np.ndarray) -> Iterator[np.ndarray]:
    """Each text's sorted distinct shingle hashes."""
    w = Words(LOWER[data], off)
    h = w.hashes()
    for a, b in zip(w.first[:-1], w.first[1:], strict=True):
        own = h[a:b]
        yield np.unique(window_hashes(own, SHINGLE)) if len(own) >= SHINGLE else window_hashes(own, len(own), 100 + len(own))[:1] if len(own) else own


def signature(s: np.ndarray) -> np.ndarray:
    """Least values of a set under multiply-shift hashes, one for each constant."""
    out = np.full(HASHES, 0xFFFFFFFF, np.uint32)
    step = (1 << 16) // HASHES
    with np.errstate(over="ignore"):
        for lo in range(0, len(s), step):
            np.minimum(out, ((s[lo : lo + step, None] * A) >> np.uint64(32)).min(axis=0).astype(np.uint32), out=out)
    return out


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, nameless (a null doc_id, see `keyed`), n_shingles, digest (of the set), sig (HASHES 32-bit values)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, off in text_slices(batch, "text"):
                n, digest, sig = [], [], []
                for s in shingle_sets(data, off):
                    n.append(len(s))
                    digest.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None)
                    sig.append(signature(s).tobytes() if len(s) else None)
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id")[lo:hi], "nameless": batch.column("nameless")[lo:hi], "n_shingles": pa.array(n, pa.int64()), "digest": pa.array(digest, pa.binary()), "sig": pa.array(sig, pa.binary())})

    return keyed(docs).mapInArrow(lean(run), "doc_id long, nameless boolean, n_shingles long, digest binary, sig binary")


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, text without nulls: a null doc_id becomes a digest of its text, above the ids of others."""
    return docs.select(row_key(docs).alias("doc_id"), text_of(docs).alias("text"), F.col("doc_id").isNull().alias("nameless"))


def row_key(docs: DataFrame) -> Column:
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_IDS) + F.xxhash64(text_of(docs)).bitwiseAND(NULL_IDS - 1))


def region_keys(order: np.ndarray, depth: int) -> np.ndarray:
    """A 64-bit key of each row's tree-and-first-values; order: rows x (1 + values), the tree first."""
    key = np.zeros(len(order), np.uint64)
    with np.errstate(over="ignore"):
        for j in range(depth + 1):
            key = mix(key + order[:, j].astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15) * np.uint64(j + 1))
    return key.view(np.int64)


def sketches(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """The values of a batch's column sig, and a byte of each."""
    sig = np.frombuffer(b"".join(batch.column("sig").to_pylist()), np.uint32).reshape(-1, HASHES)
    return sig, (sig & 0xFF).astype(np.uint8)


def rows_of(matrix: np.ndarray) -> pa.Array:
    return pa.array([r.tobytes() for r in matrix], pa.binary())


def forest(reps: DataFrame) -> DataFrame:
    """rep, sig → one row per tree: k0 ... k3 (region keys by depth), tail (the next values' bytes, the order within a region), rep, sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        turns = tree_turns()
        for batch in batches:
            for lo in range(0, len(batch), 4096):
                part = batch.slice(lo, 4096)
                sig, bytes_ = sketches(part)
                sketch = rows_of(bytes_)
                for t in range(TREES):
                    order = np.concatenate((np.full((len(sig), 1), t, np.uint32), sig[:, turns[t]]), axis=1)
                    tail = np.ascontiguousarray(order[:, 1 + DEPTHS[0] : 7 + DEPTHS[0]], ">u4")
                    columns = {f"k{i}": pa.array(region_keys(order, d)) for i, d in enumerate(DEPTHS)}
                    yield pa.RecordBatch.from_pydict({"rep": part.column("rep"), **columns, "tail": rows_of(tail), "sketch": sketch})

    return reps.mapInArrow(lean(run), "rep long, " + ", ".join(f"k{i} long" for i in range(len(DEPTHS))) + ", tail binary, sketch binary")


def regions(trees: DataFrame, limits: Limits) -> DataFrame:
    """key, k0, tail, rep, sketch: every row under the key of the first depth at which its region is small enough."""
    key, hot = F.col("k0"), None
    for i in range(len(DEPTHS)):
        rows = trees if hot is None else trees.join(hot, f"k{i - 1}", "left_semi")
        crowd = stored(rows.groupBy(f"k{i}").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > limits.region), "crowded")
        n, most = crowd.agg(F.count(F.lit(1)), F.max("n")).first()
        if not n:
            break
        hot = F.broadcast(crowd) if n <= BROADCAST_KEYS else crowd
        trees = trees.join(hot.withColumnRenamed("n", f"h{i}"), f"k{i}", "left")
        if i == len(DEPTHS) - 1:
            return salted(trees.select("*", key.alias("key")), f"k{i}", f"h{i}", most, limits.region)
        key = F.when(F.col(f"h{i}").isNotNull() & (key == F.col(f"k{i}")), F.col(f"k{i + 1}")).otherwise(key)
    return trees.select(key.alias("key"), "k0", "tail", "rep", "sketch")


def salted(trees: DataFrame, k: str, size: str, most: int, part: int) -> DataFrame:
    """Rows whose region k is crowded go to parts of about `part` rows, another dealing in every tree; the
    first members of parts go to parts again, level by level, until one part holds all that are left."""
    wanted = ("key", "k0", "tail", "rep", "sketch")
    out = trees.filter(F.col(size).isNull()).select(*wanted)
    rows = trees.filter(F.col(size).isNotNull()).select(F.col(k).alias("k"), F.col(size).alias("n"), "k0", "tail", "rep", "sketch")
    level = 0
    while True:
        rows = rows.withColumn("parts", F.ceil(F.col("n") / part)).withColumn("s", F.pmod(F.xxhash64("rep", "k", F.lit(level)), F.col("parts")))
        out = out.unionByName(rows.select(F.xxhash64(F.lit("salt"), "k", "s", F.lit(level)).alias("key"), "k0", "tail", "rep", "sketch"))
        most = -(-most // part)
        if most <= 1:
            return out
        firsts = rows.groupBy("k", "parts", "s").agg(F.min(F.struct("rep", "k0", "tail", "sketch")).alias("x"))
        rows = firsts.filter("parts > 1").select("k", F.col("parts").alias("n"), "x.k0", "x.tail", "x.rep", "x.sketch")
        level += 1


def neighbours(sketch: np.ndarray, limits: Limits) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Candidate pairs (places, agreement) of one region's rows in the tree's order."""
    m = len(sketch)
    if m <= limits.small:
        i, j = np.triu_indices(m, 1)
    else:
        i = np.concatenate([np.arange(m - d) for d in range(1, limits.near + 1)])
        j = i + np.repeat(np.arange(1, limits.near + 1), m - np.arange(1, limits.near + 1))
    n = (sketch[i] == sketch[j]).sum(axis=1)
    good = n >= AGREE
    return i[good], j[good], n[good]


def groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Runs of equal keys of sorted batches."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not len(batch):
            continue
        own = batch.column(key).to_numpy()
        cut = [0, *(np.flatnonzero(own[1:] != own[:-1]) + 1).tolist(), len(own)]
        for lo, hi in zip(cut[:-1], cut[1:], strict=True):
            if held and held[-1].column(key)[0].as_py() != own[lo]:
                yield pa.Table.from_batches(held)
                held = []
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield pa.Table.from_batches(held)


PAIR, MEMBER = 0, 1


def candidates(rows: DataFrame, limits: Limits) -> DataFrame:
    """kind, a, b, agree, wide. PAIR: candidates a < b, wide if all their regions are parts of wide ones.
    MEMBER: rep b belongs to the wide region a."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        columns = ("key", "k0", "rep")
        held = {c: np.zeros(0, np.int64) for c in columns}
        sketch = np.zeros((0, HASHES), np.uint8)

        def flush(upto: int) -> pa.RecordBatch:
            key, k0, rep = (held[c][:upto] for c in columns)
            cut = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1], [True])))
            size = np.diff(cut)
            wide = np.repeat((size > limits.small) | (key[cut[:-1]] != k0[cut[:-1]]), size)
            a, b, n, w = [], [], [], []
            for c, m in zip(cut[:-1][size > 1].tolist(), size[size > 1].tolist(), strict=True):
                i, j, k = neighbours(sketch[c : c + m], limits)
                a.append(rep[c + i])
                b.append(rep[c + j])
                n.append(k)
                w.append(wide[c + i])
            a, b, n, w = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (a, b, n, w))
            lo, hi = np.minimum(a, b), np.maximum(a, b)
            order = np.lexsort((w, hi, lo))
            first = order[np.concatenate(([True], (lo[order[1:]] != lo[order[:-1]]) | (hi[order[1:]] != hi[order[:-1]])))] if len(order) else order
            first = first[lo[first] < hi[first]]
            kind = np.repeat([PAIR, MEMBER], [len(first), int(wide.sum())])
            return pa.RecordBatch.from_pydict({
                "kind": pa.array(kind, pa.int32()), "a": pa.array(np.concatenate((lo[first], k0[wide])), pa.int64()), "b": pa.array(np.concatenate((hi[first], rep[wide])), pa.int64()),
                "agree": pa.array(np.concatenate((n[first], np.zeros(int(wide.sum())))), pa.int64()), "wide": pa.array(np.concatenate((w[first], wide[wide])).astype(bool)),
            })

        for batch in batches:
            if not len(batch):
                continue
            for c in columns:
                held[c] = np.concatenate((held[c], batch.column(c).to_numpy()))
            sketch = np.concatenate((sketch, np.frombuffer(b"".join(batch.column("sketch").to_pylist()), np.uint8).reshape(-1, HASHES)))
            upto = int(np.searchsorted(held["key"], held["key"][-1]))  # the last region may go on
            if upto:
                yield flush(upto)
                held, sketch = {c: x[upto:] for c, x in held.items()}, sketch[upto:]
        if len(sketch):
            yield flush(len(sketch))

    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = rows.repartition(parts, "key").sortWithinPartitions("key", "tail", "rep")
    found = dealt.mapInArrow(lean(run), "kind int, a long, b long, agree long, wide boolean")
    return found.groupBy("kind", "a", "b").agg(F.max("agree").alias("agree"), F.min("wide").alias("wide"))


WIDE = 6  # bytes of a shingle hash that travel


def packed_sets(docs: DataFrame) -> DataFrame:
    """id, n, items: the sorted set of each text, WIDE bytes an item."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, off in text_slices(batch, "text"):
                n, items = [], []
                for s in shingle_sets(data, off):
                    n.append(len(s))
                    items.append(s.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :WIDE].tobytes())
                yield pa.RecordBatch.from_pydict({"id": batch.column("doc_id")[lo:hi], "n": pa.array(n, pa.int64()), "items": pa.array(items, pa.binary())})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text")).mapInArrow(lean(run), "id long, n long, items binary")


def wide(b: bytes) -> np.ndarray:
    out = np.zeros((len(b) // WIDE, 8), np.uint8)
    out[:, :WIDE] = np.frombuffer(b, np.uint8).reshape(-1, WIDE)
    return out.view("<u8").ravel()


def confirmed(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs whose full sets have 100 |A and B| >= PERCENT |A or B|."""
    left = sets.select(F.col("id").alias("a"), F.col("items").alias("x"), F.col("n").alias("p"))
    right = sets.select(F.col("id").alias("b"), F.col("items").alias("y"), F.col("n").alias("q"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep, name, held = [], None, None
            for a, x, y in zip(batch.column("a").to_pylist(), batch.column("x"), batch.column("y"), strict=True):
                if a != name:
                    name, held = a, wide(x.as_py())
                other = wide(y.as_py())
                both = len(np.intersect1d(held, other, assume_unique=True))
                keep.append(100 * both >= PERCENT * (len(held) + len(other) - both))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    sized = F.lit(100) * F.least("p", "q") >= F.lit(PERCENT) * F.greatest("p", "q")
    return pairs.select("a", "b").join(left, "a").join(right, "b").filter(sized).select("a", "b", "x", "y").mapInArrow(lean(run), "a long, b long")


def small(df: DataFrame, rows: int) -> DataFrame:
    """df, to be broadcast if it is known to have few rows."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def best_of_each(pairs: DataFrame) -> DataFrame:
    """For each document the pair with the highest agreement."""
    order = F.struct("agree", (-F.col("a")).alias("i"), (-F.col("b")).alias("j"))
    ends = pairs.withColumn("d", F.explode(F.array("a", "b")))
    return ends.groupBy("d").agg(F.max(order).alias("o")).select((-F.col("o.i")).alias("a"), (-F.col("o.j")).alias("b")).distinct()


# ---- wide regions, tile by tile -----------------------------------------------------------

TARGET, PROBE, BOTH = 0, 1, 2


def tiles(rows: DataFrame, limits: Limits) -> DataFrame | None:
    """rows (k0, rep, component, n, ...) of regions with several components, with tile and role.

    Members outside their region's largest component are probes, all members are targets, and every
    probe meets every target in one tile: blocks of probes times blocks of targets, whose number follows
    from the region's members and shingles. None if no region has two components."""
    per = rows.groupBy("k0", "component").agg(F.count(F.lit(1)).alias("c"), F.sum("n").alias("s"))
    whole = per.groupBy("k0").agg(F.max(F.struct("c", "component", "s")).alias("top"), F.count(F.lit(1)).alias("k"), F.sum("c").alias("m"), F.sum("s").alias("w")).filter("k > 1")
    least, most = limits.block
    block = F.least(F.greatest(F.ceil(F.col("m") / 3), F.lit(least)), F.lit(most))
    count = lambda m, w: F.greatest(F.ceil(m / block), F.ceil(w / F.lit(limits.weight)), F.lit(1)).cast("long")
    shape = stored(whole.select("k0", F.col("top.component").alias("_top"), count(F.col("m") - F.col("top.c"), F.col("w") - F.col("top.s")).alias("_p"), count(F.col("m"), F.col("w")).alias("_t")), "shapes")
    regions_ = shape.count()
    if not regions_:
        return None
    place = lambda role, n: F.pmod(F.xxhash64("rep", "k0", F.lit(role)), F.col(n))
    cell = lambda i, j, role: F.struct(i.cast("long").alias("i"), j.cast("long").alias("j"), role.cast("int").alias("role"))
    probe = F.col("component") != F.col("_top")
    as_target = F.transform(F.sequence(F.lit(0).cast("long"), F.col("_p") - 1), lambda i: cell(i, F.col("_own_t"), F.lit(TARGET)))
    as_probe = F.transform(F.sequence(F.lit(0).cast("long"), F.col("_t") - 1), lambda j: cell(F.col("_own_p"), j, F.lit(PROBE)))
    alone = F.array(cell(F.lit(0), F.lit(0), F.when(probe, BOTH).otherwise(TARGET)))
    cells = F.when((F.col("_p") == 1) & (F.col("_t") == 1), alone).when(probe, F.concat(as_target, as_probe)).otherwise(as_target)
    out = rows.join(small(shape, regions_), "k0").withColumn("_own_t", place(TARGET, "_t")).withColumn("_own_p", place(PROBE, "_p"))
    out = out.withColumn("_c", F.explode(cells)).withColumn("tile", F.xxhash64("k0", "_c.i", "_c.j")).withColumn("role", F.col("_c.role"))
    return out.drop("_top", "_p", "_t", "_own_t", "_own_p", "_c")


def in_order(rows: DataFrame) -> DataFrame:
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartition(parts, "tile").sortWithinPartitions("tile")


def sides(tile: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Places of the probes and of the targets of a tile."""
    role = tile.column("role").to_numpy()
    return np.flatnonzero(role != TARGET), np.flatnonzero(role != PROBE)


def agreement(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """How many bytes each row of x shares with each of y."""
    out = np.zeros((len(x), len(y)), np.uint8)
    for lo in range(0, len(x), 128):
        part = out[lo : lo + 128]
        for j in range(x.shape[1]):
            part += x[lo : lo + 128, j, None] == y[None, :, j]
    return out


def lively(members: DataFrame) -> DataFrame:
    """tiles with sketch → k0, rep of members that agree with one of another component."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for tile in groups(batches, "tile"):
            p, t = sides(tile)
            rep, comp = tile.column("rep").to_numpy(), tile.column("component").to_numpy()
            sketch = np.frombuffer(b"".join(tile.column("sketch").to_pylist()), np.uint8).reshape(-1, HASHES)
            met = (agreement(sketch[p], sketch[t]) >= AGREE) & (comp[p, None] != comp[None, t])
            found = np.unique(np.concatenate((p[met.any(axis=1)], t[met.any(axis=0)])))
            yield pa.RecordBatch.from_pydict({"k0": pa.array(tile.column("k0").to_numpy()[found]), "rep": pa.array(rep[found])})

    return in_order(members).mapInArrow(lean(run), "k0 long, rep long").distinct()


def intersections(x: list[np.ndarray], y: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each set of x with each of y."""
    p, t = len(x), len(y)
    n = np.array([len(s) for s in (*x, *y)])
    own = np.repeat(np.arange(p + t), n)
    name, item = np.unique(np.concatenate((*x, *y)), return_inverse=True)
    left = own < p
    f, g = np.bincount(item[left], minlength=len(name)), np.bincount(item[~left], minlength=len(name))
    out = np.zeros((p, t), np.float32)
    often = f * g * 64 > p * t
    for dims in np.array_split(np.flatnonzero(often), max(1, -(-int(often.sum()) // 2048))):
        if len(dims):
            at = np.full(len(name), -1)
            at[dims] = np.arange(len(dims))
            hit = at[item] >= 0
            one = np.zeros((p + t, len(dims)), np.float32)
            one[own[hit], at[item[hit]]] = 1
            out += one[:p] @ one[p:].T
    seldom = ~often & (f > 0) & (g > 0)
    mine, theirs = left & seldom[item], ~left & seldom[item]
    row, what = own[mine], item[mine]
    order = np.argsort(item[theirs], kind="stable")
    column, begin = (own[theirs] - p)[order], np.searchsorted(item[theirs][order], what)
    many = g[what]
    step = np.searchsorted(np.cumsum(many), np.arange(0, int(many.sum()), 4_000_000), "left").tolist()
    for lo, hi in zip(step, [*step[1:], len(many)][: len(step)], strict=True):
        k = many[lo:hi]
        within = np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k)
        np.add.at(out.reshape(-1), np.repeat(row[lo:hi], k) * t + column[np.repeat(begin[lo:hi], k) + within], 1)
    return out


def linked(members: DataFrame) -> DataFrame:
    """tiles with items (full sets) → a, b: a star for each component that the links of a tile form."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for tile in groups(batches, "tile"):
            p, t = sides(tile)
            if not len(p):
                continue
            rep, comp = tile.column("rep").to_numpy(), tile.column("component").to_numpy()
            sets = [wide(x.as_py()) for x in tile.column("items")]
            n = np.array([len(s) for s in sets])
            both = intersections([sets[i] for i in p], [sets[i] for i in t]).astype(np.int64)
            i, j = np.nonzero((both * (100 + PERCENT) >= PERCENT * (n[p, None] + n[None, t])) & (comp[p, None] != comp[None, t]))
            if len(i):
                ids, root = local_roots(rep[p[i]], rep[t[j]])
                yield pa.RecordBatch.from_pydict({"a": pa.array(ids[ids != root]), "b": pa.array(root[ids != root])})

    return in_order(members).mapInArrow(lean(run), "a long, b long")


def join_wide(members: DataFrame, classes: DataFrame, docs: DataFrame, sets: DataFrame, where: DataFrame, limits: Limits) -> DataFrame:
    """where (id, component) after all pairs between different components of a wide region (members: k0, rep) have been tested."""
    placed = members.join(small(where.withColumnRenamed("id", "rep"), where.count()), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    faces = classes.select("rep", F.col("n_shingles").alias("n"), "sig").join(members.select("rep").distinct(), "rep", "left_semi")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                yield pa.RecordBatch.from_pydict({"rep": batch.column("rep"), "n": batch.column("n"), "sketch": rows_of(sketches(batch)[1])})

    faces = faces.mapInArrow(lean(run), "rep long, n long, sketch binary")
    placed = stored(placed.join(faces, "rep"), "placed")
    dealt = tiles(placed, limits)
    live = None if dealt is None else stored(lively(dealt), "lively")
    wanted = 0 if live is None else live.select("rep").distinct().count()
    if not wanted:
        return where
    lively_ids = live.select(F.col("rep").alias("id")).distinct()
    missing = stored(lively_ids.join(sets.select("id"), "id", "left_anti").withColumnRenamed("id", "doc_id"), "wanted")
    more = packed_sets(docs.join(small(missing, missing.count()), "doc_id", "left_semi"))
    own = sets.join(small(lively_ids, wanted), "id", "left_semi").unionByName(more)
    dealt = tiles(placed.drop("sketch").join(small(live, live.count()), ["k0", "rep"], "left_semi"), limits)
    if dealt is None:
        return where
    dealt = dealt.join(own.select(F.col("id").alias("rep"), "items"), "rep")
    new = stored(linked(dealt), "linked")
    return components(where.select(F.col("id").alias("a"), F.col("component").alias("b")).unionByName(new)) if new.count() else where


def near_duplicates(docs: DataFrame, limits: Limits = Limits()) -> DataFrame:  # noqa: B008
    """doc_id, n_shingles, component_id, kept for every document."""
    sigs = stored(signatures(docs), "signatures")
    classes = stored(sigs.filter("digest is not null").groupBy("digest", "sig", "n_shingles").agg(F.min("doc_id").alias("rep")), "classes")
    found = stored(candidates(regions(forest(classes.select("rep", "sig")), limits), limits), "candidates")
    pairs = found.filter(F.col("kind") == PAIR).select("a", "b", "agree", "wide")
    members = found.filter(F.col("kind") == MEMBER).select(F.col("a").alias("k0"), F.col("b").alias("rep"))
    rows = keyed(docs)
    wanted = stored(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "wanted")
    sets = stored(packed_sets(rows.join(small(wanted, wanted.count()), "doc_id", "left_semi")), "sets")
    links, rest = None, pairs
    for last in (False, False, True):
        # pairs of wide regions alone are not tested one by one: those regions are worked whole
        chosen = stored(rest.filter(~F.col("wide")).select("a", "b") if last else best_of_each(rest), "chosen")
        n = chosen.count()
        if links is not None and not n:
            continue
        new = stored(confirmed(chosen, sets), "confirmed")
        links = new if links is None else links.unionByName(new)
        where = components(links)
        if not last:
            where_n = where.count()
            side = lambda c, x: small(where.select(F.col("id").alias(c), F.col("component").alias(x)), where_n)  # noqa: E731, B023
            rest = rest.join(small(chosen, n), ["a", "b"], "left_anti").join(side("a", "ca"), "a", "left").join(side("b", "cb"), "b", "left")
            rest = stored(rest.filter(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b", "agree", "wide"), "apart")
    where = join_wide(members, classes, rows, sets, where, limits)
    placed = classes.select("digest", "rep").join(small(where.withColumnRenamed("id", "rep"), where.count()), "rep", "left").select("digest", F.coalesce("component", "rep").alias("component_id"))
    out = sigs.select("doc_id", "nameless", "n_shingles", "digest").join(placed, "digest", "left").withColumn("component_id", F.coalesce("component_id", "doc_id"))
    return out.select(F.when(~F.col("nameless"), F.col("doc_id")).alias("doc_id"), "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))


def op1_lsh_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate classes of all documents."""
    return near_duplicates(table(spark, sf_dir, "documents"))
