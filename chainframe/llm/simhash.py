"""SimHash near-duplicates by a segment-popcount embedding.

A fingerprint of 64 bits is cut in 32 segments of two bits; the vector of the segments' bit counts is its embedding, packed in
one long.  The Manhattan distance of two embeddings is a lower bound of the Hamming distance, so links of at most ``radius`` bits
are a range join on a grid: of any number of blocks of segments all but ``radius`` are equal in a linked pair, so every choice of that
many blocks, with its place, is a cell of the grid, and a fingerprint enters a fixed number of cells.  Candidates of a cell pass the
Manhattan bound, then the exact Hamming distance.  The number of blocks grows with the number of fingerprints (``blocks_for``): more
blocks make finer cells, so that a cell holds a few fingerprints at any size.

Documents fold to distinct fingerprints before anything else (a group of copies is one fingerprint).  A cell that holds
more than ``CELL_LIMIT`` distinct fingerprints all the same, as a crowd of near copies does, is not paired up: its fingerprints are
written with all their one-bit variants, and those that share a variant are within two bits of each other.  At most 65 fingerprints
share a variant, so that way is bounded and exact too.  Links between fingerprints are joined into components (``components``).

Defined results: a null text is empty; texts without a word have fingerprint zero and link like any other; a text with fewer
words than the shingle is one shingle; repeated rows and null ids get their component like any row (its id is the smallest
one, nulls aside); an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from chainframe.llm.common import even_join, parted_join, written

HASH_SEED = 42
SHINGLE = 3
RADIUS = 2
#: Distinct fingerprints in a grid cell up to which its candidates are paired; beyond, the one-bit variants decide.
CELL_LIMIT = 48
#: Fingerprints that a cell should hold on average, and bits of information in the bit count of a segment of a random fingerprint.
CELL_MEAN, SEGMENT_BITS = 4, 1.5
#: Fixed value: the low bit of each two-bit segment.
LOW_BITS = 0x5555555555555555


# --- fingerprints ----------------------------------------------------------------------------------------------------


def shingle_hashes(data: bytes, k: int) -> np.ndarray:
    """XXH64 of the k-word shingles of a text in UTF-8, A-Z in lower case, repeats included."""
    w = data.lower().split()  # of bytes: splits at the six ASCII blanks, lowers A-Z only
    if not w:
        return np.empty(0, np.uint64)
    if len(w) < k:
        return np.array([xxhash.xxh64_intdigest(b" ".join(w), HASH_SEED)], np.uint64)
    h = xxhash.xxh64_intdigest
    return np.fromiter((h(s, HASH_SEED) for s in map(b" ".join, zip(*(w[i:] for i in range(k)), strict=False))), np.uint64, len(w) - k + 1)


def majority(h: np.ndarray) -> int:
    """64 bits, each set where more than half of the hashes have it."""
    if not len(h):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 14):
        ones += np.unpackbits(h[at : at + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view(np.uint64)[0])


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _fingerprint_rows(shingle: int):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [_signed(majority(shingle_hashes(x.as_py() or b"", shingle))) for x in b.column("data")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(found, pa.int64())], names=["doc_id", "fp"])

    return rows


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and fp (64 bits in a long) of every document."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("data")).mapInArrow(_fingerprint_rows(shingle), "doc_id long, fp long")


# --- range join on the popcount grid -----------------------------------------------------------------------------------


def embedding(fp: Column) -> Column:
    """Bit counts of the 32 two-bit segments, two bits each in a long."""
    low, next_bit = F.lit(LOW_BITS), F.shiftrightunsigned(fp, 1)
    return fp.bitwiseXOR(next_bit).bitwiseAND(low).bitwiseOR(F.shiftleft(fp.bitwiseAND(next_bit).bitwiseAND(low), 1))


def manhattan(a: Column, b: Column) -> Column:
    """Manhattan distance of two packed embeddings (counts 0, 1, 2: a field differs by 2 where only its high bit differs)."""
    low, x = F.lit(LOW_BITS), a.bitwiseXOR(b)
    return F.bit_count(x.bitwiseAND(low)) + F.lit(2) * F.bit_count(F.shiftrightunsigned(x, 1).bitwiseAND(low).bitwiseAND(F.bitwise_not(x)))


def blocks_for(n: int, radius: int) -> int:
    """Blocks of segments for ``n`` fingerprints: as few as keep the mean cell of random fingerprints below CELL_MEAN."""
    return next((m for m in range(radius + 2, 13) if n <= CELL_MEAN * 2 ** (SEGMENT_BITS * 32 * (m - radius) / m)), 13)


def cells(vec: Column, radius: int, n_blocks: int) -> Column:
    """Cells of the grid that an embedding enters: all choices of ``n_blocks - radius`` blocks with their place and their counts."""
    edges = [2 * (32 * i // n_blocks) for i in range(n_blocks + 1)]
    masks = [((1 << edges[i + 1]) - 1) ^ ((1 << edges[i]) - 1) for i in range(n_blocks)]
    return F.array(*[F.struct(F.lit(k).alias("place"), vec.bitwiseAND(F.lit(_signed(sum(masks[i] for i in chosen)))).alias("part")) for k, chosen in enumerate(combinations(range(n_blocks), n_blocks - radius))])


def links(fps: DataFrame, radius: int = RADIUS, cell_limit: int = CELL_LIMIT, n_blocks: int | None = None) -> DataFrame:
    """Links (a, b) between distinct fingerprints of ``fps`` (column fp) that join all within ``radius`` bits.

    From cells up to ``cell_limit``: every pair within ``radius``.  From fuller ones: for each one-bit variant, its smallest
    fingerprint with every other; all of them are within two bits, and any two within two bits share a variant.
    """
    if not 0 <= radius <= 2:
        raise ValueError("radius is 0, 1 or 2")
    n_blocks = n_blocks or blocks_for(fps.count(), radius)
    placed = fps.select("fp", F.explode(cells(embedding(F.col("fp")), radius, n_blocks)).alias("c")).select("fp", "c.place", "c.part")
    counts = placed.groupBy("place", "part").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    met = written(placed.join(counts, ["place", "part"]), "simhash_cells")
    near = lambda a, b: (b > a) & (manhattan(embedding(a), embedding(b)) <= radius) & (F.bit_count(a.bitwiseXOR(b)) <= radius)
    some = met.where(F.col("n") <= cell_limit).groupBy("place", "part").agg(F.collect_list("fp").alias("fps"))
    pairs = some.select(F.explode("fps").alias("a"), "fps").select("a", F.explode(F.filter("fps", lambda b: near(F.col("a"), b))).alias("b"))
    full = met.where(F.col("n") > cell_limit).select("fp").distinct()
    bits = F.concat(F.array(F.lit(0).cast("long")), F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: F.call_function("shiftleft", F.lit(1).cast("long"), i)))
    variants = full.select("fp", F.explode(F.transform(bits, lambda m: F.col("fp").bitwiseXOR(m))).alias("variant"))
    shared = variants.groupBy("variant").agg(F.sort_array(F.collect_list("fp")).alias("fps")).where(F.size("fps") > 1)
    stars = shared.select(F.get("fps", F.lit(0)).alias("a"), F.explode(F.slice("fps", 2, 64)).alias("b")).where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius)
    if radius < 2:  # a variant's fingerprints may be two bits apart, so all its pairs are tried (65 fingerprints at most)
        stars = shared.select(F.explode("fps").alias("a"), "fps").select("a", F.explode(F.filter("fps", lambda b: near(F.col("a"), b))).alias("b"))
    return pairs.union(stars).distinct()


# --- components ------------------------------------------------------------------------------------------------------


#: Edges up to which one task joins them, and nodes that a task holds at once.
ONE_TASK, HELD_NODES = 250_000, 500_000


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (a, b) that join the same nodes as those of the task: each node with the smallest of its component there."""
    root: dict = {}

    def top(c):
        while root[c] != c:
            root[c] = root[root[c]]
            c = root[c]
        return c

    def stars(kind: pa.DataType) -> pa.RecordBatch:
        ends = [(n, r) for n in root if (r := top(n)) != n]
        return pa.RecordBatch.from_arrays([pa.array([n for n, _ in ends], kind), pa.array([r for _, r in ends], kind)], names=["a", "b"])

    kind = None
    for batch in batches:
        kind = batch.schema.field("a").type
        for x, y in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True):
            root.setdefault(x, x), root.setdefault(y, y)
            u, v = top(x), top(y)
            root[max(u, v)] = min(u, v)
        if len(root) > HELD_NODES:
            yield stars(kind)
            root.clear()
    if root:
        yield stars(kind)


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of ``edges``, root the smallest node reachable.

    Each task first keeps a forest of its own edges.  If at most ONE_TASK are left, one task joins them: a plan for each step would cost the
    driver more.  Otherwise alternating large-star and small-star steps until nothing changes; each step's edges are written to the shared
    folder.  Nodes are numbers, strings or binary; a hub costs one partial row per task in the minimum and is dealt in parts in the join.
    """
    x, y = F.col(a), F.col(b)
    e = edges.where(x != y).select(F.greatest(x, y).alias("a"), F.least(x, y).alias("b"))
    e = written(e.mapInArrow(_forest, e.schema), "components")
    if e.count() <= ONE_TASK:
        e = written(e.coalesce(1).mapInArrow(_forest, e.schema), "components")
    else:
        e = _star_steps(written(e.distinct(), "components"))
    return e.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root")).union(e.select("b", "b").distinct().toDF("node", "root"))


def _star_steps(e: DataFrame) -> DataFrame:
    """Edges (a, b) from every node of the distinct edges ``e`` (a > b) to the smallest of its component."""
    mark = lambda d: d.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()  # noqa: E731  one row
    before = mark(e)
    while n := before[0]:
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = written(even_join(both.where("b > a"), least, ["a"], n, F.col("b")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct(), "large_stars")
        least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = even_join(large, least, ["a"], n, F.col("b")).select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.a", "e.b")
        e = written(small.where("a != b").distinct(), "components")
        now = mark(e)
        if now == before:
            break
        before = now
    return e


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits) and component_id of every document."""
    marked = written(fingerprints(docs, shingle, id_col, text_col), "fingerprints")
    fps = written(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct_fingerprints")
    joined = components(links(fps.select("fp"), radius))
    rooted = fps.join(joined, fps["fp"] == joined["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    owner = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    by_fp = rooted.join(owner, "root").select("fp", "component_id")
    return marked.join(by_fp, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# --- one document of each group of similar ones ------------------------------------------------------------------------

#: Sampled features of a document's five-word shingles, and how many of them make a sub-fingerprint.
STAGE_SHINGLE, N_SAMPLES, ROWS, BANDS = 5, 128, 4, 24
#: Similarity (Jaccard, of the sets of five-word shingles) from which documents count as near copies.  Pairs whose estimate from N_SAMPLES
#: features lies more than ALLOWANCE (five standard errors) below it are not compared exactly.
SIMILARITY, ALLOWANCE = 0.8, 0.18
#: Classes in a place up to which its unlinked pairs are looked for in one piece, by sampled features; fuller places are cut in blocks of about
#: BLOCK_CLASSES classes or BLOCK_SHINGLES shingles, and every pair of blocks is compared by the sets themselves.
PLACE_LIMIT, BLOCK_CLASSES, BLOCK_SHINGLES = 64, 256, 100_000


@functools.cache
def _sampling() -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(7)
    return r.integers(0, 1 << 32, N_SAMPLES, dtype=np.uint64).astype(np.uint32) | np.uint32(1), r.integers(0, 1 << 32, N_SAMPLES, dtype=np.uint64).astype(np.uint32)


def _spread(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def sketch(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Minima of N_SAMPLES hash orders over the shingles, and the SimHash of each run of ROWS of them."""
    mult, flip = _sampling()
    low = np.full(N_SAMPLES, 0xFFFFFFFF, np.uint32)
    short = (h ^ (h >> np.uint64(32))).astype(np.uint32)
    for at in range(0, len(short), 2048):
        part = (short[at : at + 2048, None] ^ flip) * mult
        part ^= part >> np.uint32(15)
        np.minimum(low, part.min(0), out=low)
    feature = _spread(low[: BANDS * ROWS].astype(np.uint64) + (np.arange(BANDS * ROWS, dtype=np.uint64) << np.uint64(32)))
    ones = np.unpackbits(feature.view(np.uint8).reshape(BANDS, ROWS, 8), axis=2, bitorder="little").sum(1)
    return low, np.packbits(2 * ones > ROWS, axis=1, bitorder="little").view(np.int64).ravel()


SKETCHES = pa.schema([("doc_id", pa.int64()), ("tkey", pa.int64()), ("sig", pa.binary()), ("fp", pa.int64()), ("bands", pa.list_(pa.int64())), ("low", pa.binary())])


def _sketch_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        out: list[list] = [[], [], [], []]
        for x in b.column("data"):
            h = shingle_hashes(x.as_py() or b"", STAGE_SHINGLE)
            fp, u = _signed(majority(h)), np.unique(h)
            low, bands = sketch(u)
            for held, v in zip(out, (xxhash.xxh128_digest(u.tobytes()), fp, bands, low.astype("<u2").tobytes()), strict=True):
                held.append(v)
        yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("tkey"), pa.array(out[0], pa.binary()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.list_(pa.int64())), pa.array(out[3], pa.binary())], schema=SKETCHES)


def _agreement(a, b):
    import pandas as pd

    return pd.Series([float(np.mean(np.frombuffer(x, "<u2") == np.frombuffer(y, "<u2"))) for x, y in zip(a, b, strict=True)])


def _set_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        sets = [np.unique(shingle_hashes(x.as_py() or b"", STAGE_SHINGLE)).view(np.int64) for x in b.column("data")]
        yield pa.RecordBatch.from_arrays([b.column("sig"), pa.array(sets, pa.list_(pa.int64()))], names=["sig", "shingles"])


def _jaccard(a, b):
    import pandas as pd

    out = []
    for x, y in zip(a, b, strict=True):
        both = len(np.intersect1d(x, y, assume_unique=True))
        out.append(both / max(1, len(x) + len(y) - both))
    return pd.Series(out, dtype="float64")


def shingle_sets(wanted: DataFrame, rows: DataFrame, classes: DataFrame) -> DataFrame:
    """(sig, shingles) of the classes in ``wanted`` (sig), from the text of one document of each."""
    of = wanted.join(classes.select("sig", F.col("first.doc_id").alias("of_id"), F.col("first.tkey").alias("of_key")), "sig")
    texts = rows.join(of, F.col("doc_id").eqNullSafe(F.col("of_id")) & (F.col("tkey") == F.col("of_key"))).select("sig", "data")
    return written(texts.mapInArrow(_set_rows, "sig binary, shingles array<long>").dropDuplicates(["sig"]), "similar_sets")


def verified(pairs: DataFrame, rows: DataFrame, classes: DataFrame, similarity: float) -> DataFrame:
    """The ``pairs`` (sig, hub) of classes whose sets of shingles are at least ``similarity`` alike, by the sets of one document of each."""
    pairs = written(pairs, "similar_candidates")
    sets = shingle_sets(pairs.select("sig").union(pairs.select("hub")).distinct(), rows, classes)
    # the narrow pairs are dealt by hub first, so that a hub's set goes once to each part of its pairs; sets of members are met last
    both = even_join(pairs, sets.select(F.col("sig").alias("hub"), F.col("shingles").alias("hub_shingles")), ["hub"], pairs.count(), F.col("sig")).join(sets, "sig")
    return both.where(F.pandas_udf(_jaccard, "double")("shingles", "hub_shingles") >= similarity).select("sig", "hub")


def promising(pairs: DataFrame, classes: DataFrame, similarity: float) -> DataFrame:
    """The ``pairs`` (sig, hub) that the sampled features do not rule out.

    Both joins are with a written table, so Spark itself splits the rows of a hub that fill a task.
    """
    low = classes.select("sig", "low")
    compared = pairs.join(low, "sig").join(low.select(F.col("sig").alias("hub"), F.col("low").alias("hub_low")), "hub")
    return compared.where(F.pandas_udf(_agreement, "double")("low", "hub_low") >= similarity - ALLOWANCE).select("sig", "hub")


def candidates(place: int, a: list[dict], b: list[dict], similarity: float, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Places in ``a`` and ``b`` of pairs that the sampled features do not rule out, likeliest first.

    Only pairs of different components, and those whose first common place is this one, so that no pair is tried in two places.
    """
    low = [np.frombuffer(b"".join(m["low"] for m in x), "<u2").reshape(len(x), -1) for x in (a, b)]
    parts = [np.array([m["parts"] for m in x], np.int64) for x in (a, b)]
    names = {c: k for k, c in enumerate({m["comp"] for m in (*a, *b)})}
    comp = [np.array([names[m["comp"]] for m in x]) for x in (a, b)]
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for at in range(0, len(a), 64):
        rows = slice(at, at + 64)
        first = (parts[0][rows, None, :] == parts[1][None, :, :]).argmax(2) == place + 1
        agreement = (low[0][rows, None, :] == low[1][None, :, :]).mean(2, dtype=np.float32)
        some = first & (agreement >= similarity - ALLOWANCE) & (comp[0][rows, None] != comp[1][None, :])
        i, j = np.nonzero(some)
        i += at
        keep = i > j if same else np.ones(len(i), bool)
        found.append((i[keep], j[keep], agreement[i[keep] - at, j[keep]]))
    i, j, agreement = (np.concatenate(x) for x in zip(*found, strict=True))
    order = np.argsort(-agreement, kind="stable")
    return i[order], j[order]


LINKS = pa.schema([("sig", pa.binary()), ("hub", pa.binary())])


def _place_rows(similarity: float):
    """Pairs of each small place (place, all) that the sampled features do not rule out."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list[bytes]] = [[], []]
            for place, members in zip(batch.column("place").to_pylist(), batch.column("all"), strict=True):
                m = members.as_py()
                i, j = candidates(place, m, m, similarity, True)
                out[0] += [m[k]["sig"] for k in i]
                out[1] += [m[k]["sig"] for k in j]
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.binary()), pa.array(out[1], pa.binary())], schema=LINKS)

    return rows


def _block_rows(similarity: float):
    """Links of each pair of blocks (place, lo, hi, all), by the sets of shingles; of pairs that links found before join already, none is tried."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list[bytes]] = [[], []]
            for place, lo, hi, members in zip(batch.column("place").to_pylist(), batch.column("lo").to_pylist(), batch.column("hi").to_pylist(), batch.column("all"), strict=True):
                every = members.as_py()
                a, b = ([m for m in every if m["block"] == x] for x in (lo, hi))
                root = {m["comp"]: m["comp"] for m in every}

                def top(c: bytes, root: dict[bytes, bytes] = root) -> bytes:
                    while root[c] != c:
                        root[c] = root[root[c]]
                        c = root[c]
                    return c

                sets = [[np.array(m["shingles"], np.int64) for m in x] for x in (a, b)]
                for i, j in zip(*candidates(place, a, b, similarity, lo == hi), strict=True):
                    u, v = top(a[i]["comp"]), top(b[j]["comp"])
                    if u == v:
                        continue
                    x, y = sets[0][i], sets[1][j]
                    if min(len(x), len(y)) < similarity * max(len(x), len(y)):
                        continue
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    if both >= similarity * max(1, len(x) + len(y) - both):
                        root[u] = v
                        out[0].append(a[i]["sig"])
                        out[1].append(b[j]["sig"])
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.binary()), pa.array(out[1], pa.binary())], schema=LINKS)

    return rows


def unlinked_links(met: DataFrame, linked: DataFrame, rows: DataFrame, classes: DataFrame, similarity: float, place_limit: int | None = None) -> DataFrame:
    """Links (sig, hub) that no hub has found: of classes that meet in a place and are in different components of ``linked``.

    In places of up to ``place_limit`` classes the sampled features of all are compared in one piece and what they leave is verified.
    Fuller places are cut in blocks; each pair of blocks is one row with the sets of both, so no task holds more than two blocks and no pair is
    written that is not a link.  That work grows with the square of the classes of a place whose hub does not link them, and only of those.
    """
    place_limit = PLACE_LIMIT if place_limit is None else place_limit
    comp = classes.select("sig", "low", "parts").join(linked, F.col("sig") == F.col("node"), "left").select("sig", "low", "parts", F.coalesce("root", "sig").alias("comp"))
    at = met.where("met > 2").select("place", "part", "met", "sig").join(comp.select("sig", "comp"), "sig")
    mixed = at.groupBy("place", "part").agg(F.max("met").alias("met"), F.min("comp").alias("c"), F.max("comp").alias("d")).where("c != d").select("place", "part", "met")
    at = written(parted_join(at, mixed, ["place", "part"], "met", F.col("sig")).select("place", "part", "met", "sig"), "unlinked_places")
    some = at.where(F.col("met") <= place_limit).join(comp, "sig").groupBy("place", "part").agg(F.collect_list(F.struct("sig", "comp", "low", "parts")).alias("all"))
    near = some.select("place", "all").mapInArrow(_place_rows(similarity), "sig binary, hub binary")
    full = at.where(F.col("met") > place_limit)
    sets = shingle_sets(full.select("sig").distinct(), rows, classes)
    size = sets.select("sig", F.size("shingles").alias("size"))
    pieces = full.join(size, "sig").groupBy("place", "part").agg(F.max("met").alias("met"), F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK_CLASSES), F.ceil(F.sum("size") / BLOCK_SHINGLES)).cast("int").alias("n"))
    dealt = parted_join(full, pieces, ["place", "part"], "met", F.col("sig")).withColumn("block", F.pmod(F.xxhash64("sig"), F.col("n")).cast("int"))
    paired = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n") - 1))).select("place", "part", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "sig")
    held = paired.join(sets.join(comp, "sig"), "sig").groupBy("place", "part", "lo", "hi").agg(F.collect_list(F.struct("block", "sig", "comp", "low", "parts", "shingles")).alias("all"))
    by_block = held.select("place", "lo", "hi", "all").mapInArrow(_block_rows(similarity), "sig binary, hub binary")
    return verified(near, rows, classes, similarity).union(written(by_block, "block_links"))


def similar_groups(docs: DataFrame, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, tkey (hash of the text), group (smallest document of its group of similar ones, as doc_id, tkey).

    Equal sets of five-word shingles are one class.  Classes meet where their whole fingerprints are linked by the grid, or
    where one of BANDS sub-fingerprints (SimHash of ROWS sampled shingles) is equal.  Of the classes that meet in one place the one
    that meets most others is the hub; every other is compared with it, first by the sampled features, then exactly by
    the sets.  So a group of thousands of near copies costs one comparison per member and place.  Members of a place that their hub
    leaves in different components are then compared with each other (``unlinked_links``).
    """
    key = F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), key.alias("tkey"), F.col(text_col).cast("binary").alias("data"))
    marked = written(rows.mapInArrow(_sketch_rows, "doc_id long, tkey long, sig binary, fp long, bands array<long>, low binary"), "sketches")
    classes = written(marked.groupBy("sig").agg(F.min(F.struct("doc_id", "tkey")).alias("first"), F.count(F.lit(1)).alias("n"), F.min("fp").alias("fp"), F.first("bands").alias("bands"), F.first("low").alias("low")), "sketch_classes")
    whole = components(links(classes.select("fp").distinct()))
    classes = written(classes.join(whole, F.col("fp") == F.col("node"), "left").select("sig", "first", "n", "low", F.concat(F.array(F.coalesce("root", "fp")), "bands").alias("parts")), "placed_classes")
    places = classes.select("sig", "n", F.posexplode("parts").alias("place", "part")).withColumn("place", F.col("place") - 1)
    counts = written(places.groupBy("place", "part").agg(F.count(F.lit(1)).alias("met")).where("met > 1"), "sketch_counts")
    met = written(places.join(counts, ["place", "part"]), "sketch_places")
    degree = met.groupBy("sig").agg(F.sum("met").alias("degree"))
    ranked = met.join(degree, "sig").select("place", "part", "met", F.struct("degree", "n", "sig").alias("rank"))
    hubs = ranked.groupBy("place", "part").agg(F.max("met").alias("met"), F.max("rank").alias("hub")).select("place", "part", "met", F.col("hub.sig").alias("hub"))
    tried = parted_join(met, hubs, ["place", "part"], "met", F.col("sig")).where("sig != hub").select("sig", "hub").distinct()
    by_hub = written(verified(promising(tried, classes, similarity), rows, classes, similarity), "hub_links")
    rest = unlinked_links(met, components(by_hub, "sig", "hub"), rows, classes, similarity)
    linked = components(by_hub.union(rest), "sig", "hub")
    # only classes with a relative are dealt by their root
    rooted = linked.join(classes.select(F.col("sig").alias("node"), "first"), "node")
    owner = rooted.groupBy("root").agg(F.min("first").alias("group"))
    grouped = linked.join(owner, "root").select(F.col("node").alias("sig"), "group")
    final = classes.select("sig", "first").join(grouped, "sig", "left").select("sig", F.coalesce("group", "first").alias("group"))
    return marked.select("doc_id", "tkey", "sig").join(final, "sig").select("doc_id", "tkey", "group")


def one_of_each(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """``docs`` with the smallest document of each group of similar ones only; every column stays as it is.

    Rows that repeat in id and text count as copies: one of them stays.
    """
    kept = similar_groups(docs, similarity).where((F.col("group.doc_id").eqNullSafe(F.col("doc_id"))) & (F.col("group.tkey") == F.col("tkey")))
    kept = kept.groupBy(F.col("doc_id").alias("kept_id"), F.col("tkey").alias("kept_key")).agg(F.count(F.lit(1)).alias("kept_rows"))
    kept = written(kept, "kept_documents")  # narrow; both parts of the result take it, without the plan above it
    rows = docs.select(F.struct("*").alias("row"), F.col("doc_id").cast("long").alias("row_id"), F.xxhash64(F.coalesce(F.col("text"), F.lit(""))).alias("row_key"))
    chosen = rows.join(kept, F.col("row_id").eqNullSafe(F.col("kept_id")) & (F.col("row_key") == F.col("kept_key")))
    single = chosen.where("kept_rows = 1").select("row.*")
    # rows that repeat in id and text: one of them, counted along with its like in each task first
    repeated = chosen.where("kept_rows > 1").groupBy("kept_id", "kept_key").agg(F.first("row").alias("row")).select("row.*")
    return single.union(repeated)
