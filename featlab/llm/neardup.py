"""N-gram Jaccard join: MinHash LSH forest for candidates, exact verification of word shingles inside bounded tiles.

Steps
-----
1. *Signatures* (Arrow batches where the text is read): words are hashed as bytes by prefix sums, five-word shingles
   from those.  Each of ``trees`` prefix tries gets a label per text: a byte string of the trie's number and
   ``max_depth`` MinHash values of 16 bits, so that a label's prefixes are its path from the root.
2. *Forest.*  A trie node at depth d is a run of equal prefixes among the sorted labels; texts in one node are
   candidates.  Matching starts at ``max_depth`` and shortens the matched prefixes one value at a time, in all tries at
   once, until the target recall.  Two things must hold: a pair exactly at the threshold meets with probability
   1 - (1 - s^d)^trees >= ``recall``, and the recall measured on the links of the data reaches ``measured_recall``.
   The measure comes from verification: a found link of similarity s stands for 1 / (1 - (1 - s^d)^trees) links.  Data
   whose links crowd at the threshold are shortened further, and only components that grew by it are verified again.
3. *Candidate components.*  Every text of a node is linked to the node's smallest text (a star, never all pairs), and
   connected components of the stars enclose every candidate pair.  Exact copies have one digest, so they collapse here
   without being expanded.
4. *Verification.*  A component is dealt over tiles of at most 2 x ``tile`` texts (block i against block j); a tile
   counts common shingles exactly and returns one row per text: its links and the smallest text it is connected to.
   No pair ever becomes a row.  Tiles are dealt over tasks by range, so that each task gets about as many texts.
5. *Classes.*  Components of the verified connections; every row gets its class and its number of links.

``class_id`` is the smallest id of the class; ``n_links`` is the number of other rows whose shingle sets have a Jaccard
similarity of at least the threshold (exact copies included).

Why the depth is one number for all texts: every pair above the threshold is wanted, not each text's nearest few, so a
text may not stop where it has found enough; and a text that stops by what it met would miss those it had not met.

Defined results: a text with one to four words has one shingle, all its words; null texts are alone in their class
without links; texts without words link only to exact copies of themselves; repeated rows are copies of each other;
empty input gives empty output; other columns are ignored.  Counting links inside one giant group of different texts is
quadratic in arithmetic (not in rows) by definition of the count, and its texts are shipped once per block of the group.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, staged

SHINGLE = 5
SALTS = 64  # keys over which the members of a large component are dealt; only components of more than a tile have such keys
SIMILARITY = (4, 5)  # the threshold 0.8 as a fraction, so that the test is exact in integers
_ODD = np.uint64(0x9E3779B97F4A7C15)
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (bijective)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_powers = (np.ones(1, "u8"), np.ones(1, "u8"))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the odd base and of its inverse modulo 2^64."""
    global _powers
    if len(_powers[0]) < n:
        size = 1 << (n - 1).bit_length()
        inverse = np.uint64(pow(int(_ODD), -1, 1 << 64))
        _powers = tuple(np.concatenate([np.ones(1, "u8"), np.cumprod(np.full(size - 1, b, "u8"))]) for b in (_ODD, inverse))
    return _powers


def shingles_of(buffers: list[bytes], width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes of all texts, one after another, and the texts' edges in them (len + 1); repeats are kept."""
    whole = np.frombuffer(b" ".join(buffers) + b" ", np.uint8)
    ends = np.cumsum(np.fromiter((len(b) + 1 for b in buffers), "i8", len(buffers)))
    up, down = _power_tables(len(whole) + 1)
    sums = np.concatenate([np.zeros(1, "u8"), np.cumsum((whole.astype("u8") + np.uint64(1)) * up[: len(whole)])])
    space = _SPACE[whole]
    change = np.flatnonzero(np.diff(space, prepend=True))
    start, stop = change[::2], change[1::2]  # a word starts where white space ends; the text ends in white space
    word = _mix((sums[stop] - sums[start]) * down[start] + (stop - start).astype("u8"))
    last = np.searchsorted(start, ends)  # words before the end of each text
    first = np.concatenate([[0], last[:-1]])
    count = last - first
    lag = np.zeros(len(word) + width, "u8")
    lag[: len(word)] = word
    rolled = np.zeros(len(word), "u8")
    for k in range(width):
        rolled = _mix(rolled * _ODD + lag[k : k + len(word)]) if len(word) else rolled
    n = np.where(count >= width, count - width + 1, np.minimum(count, 1))
    edges = np.concatenate([[0], np.cumsum(n)])
    at = np.arange(edges[-1]) - np.repeat(edges[:-1] - first, n)
    out = rolled[at]
    for i in np.flatnonzero((count > 0) & (count < width)):
        h = np.array([count[i]], "u8")
        for k in range(first[i], last[i]):
            h = _mix(h * _ODD + word[k : k + 1])
        out[edges[i]] = h[0]
    return out, edges


def meeting(similarity, trees: int, depth: int):
    """Probability that two texts share a node of that depth in some trie."""
    return 1 - (1 - similarity**depth) ** trees


def labels_of(hashes: np.ndarray, edges: np.ndarray, trees: int, depth: int, seed: int = 17) -> np.ndarray:
    """The labels of each text as bytes (texts x trees x (1 + 2 depth)): the trie's number and its MinHash values."""
    rng = np.random.default_rng(seed)
    factor = rng.integers(0, 2**63, (trees, depth), dtype="u8") | np.uint64(1)
    shift = rng.integers(0, 2**63, (trees, depth), dtype="u8")
    full = np.flatnonzero(np.diff(edges) > 0)
    labels = np.zeros((len(edges) - 1, trees, 1 + 2 * depth), np.uint8)
    labels[:, :, 0] = np.arange(trees)
    if len(full):
        at = edges[:-1][full]
        for t in range(trees):
            for d in range(depth):
                # The high half of the product: the low bits of a multiplicative hash carry little.
                low = np.minimum.reduceat((hashes * factor[t, d] + shift[t, d]) >> np.uint64(8), at)
                labels[full, t, 1 + 2 * d : 3 + 2 * d] = (_mix(low) & np.uint64(0xFFFF)).astype(">u2").view(np.uint8).reshape(-1, 2)
    return labels


def signatures(docs: DataFrame, id_col: str, text: str, trees: int, depth: int) -> DataFrame:
    """``id, digest, labels``: one row per document, staged.  ``digest`` identifies the whole text (null for a null text)."""
    width = 1 + 2 * depth

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, max(1, batch.num_rows), 256):
                part = batch.slice(at, 256)
                bodies = [b or b"" for b in part.column(2).cast(pa.binary()).to_pylist()]
                hashes, edges = shingles_of(bodies)
                labels = labels_of(hashes, edges, trees, depth)
                empty = np.diff(edges) == 0
                one = pa.FixedSizeBinaryArray.from_buffers(pa.binary(width * trees), len(bodies), [None, pa.py_buffer(np.ascontiguousarray(labels))]).cast(pa.binary())
                one = pa.array([None if e else x.as_py() for e, x in zip(empty, one, strict=True)], pa.binary()) if empty.any() else one
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), one], [id_col, "digest", "labels"])

    kind = docs.schema[id_col].dataType.simpleString()
    source = docs.select(id_col, F.unhex(F.md5(text)).alias("digest"), text)
    return staged(source.mapInArrow(sign, f"`{id_col}` {kind}, digest binary, labels binary"), "signatures")


def nodes_of(signed: DataFrame, trees: int, max_depth: int, depth: int) -> DataFrame:
    """``digest, node``: the node of each text at that depth in every trie, named by a hash of its path."""
    width = 1 + 2 * max_depth
    paths = [F.xxhash64(F.substring("labels", t * width + 1, 1 + 2 * depth)) for t in range(trees)]
    return signed.where("labels is not null").select("digest", F.explode(F.array(*paths)).alias("node"))


def components(edges: DataFrame, a: str, b: str, out: str = "root", every: int = 1) -> DataFrame:
    """Connected components of an edge table: ``node, root`` for every node of an edge, root the smallest node.

    Each round links neighbours to the smallest root seen (min over the edge table, pre-aggregated map-side) and then
    follows pointers; rounds are staged in the shared folder.  The number of rounds grows with the logarithm of the
    longest path.  Nothing but a changed-rows count reaches the driver.
    """
    both = edges.select(F.col(a).alias("x"), F.col(b).alias("y")).where("x <> y")
    both = both.union(both.select("y", "x")).distinct()
    both = staged(both, "edges")
    state = staged(both.groupBy("x").agg(F.min("y").alias("y")).select(F.col("x").alias("node"), F.least("x", "y").alias(out)), "roots")
    while True:
        known = state.select(F.col("node").alias("y"), F.col(out).alias("seen"))
        near = both.join(known, "y").groupBy("x").agg(F.min("seen").alias("near"))
        # Both a node and the root it had so far learn of the smaller root.
        told = state.join(near.withColumnRenamed("x", "node"), "node").select("node", F.col(out).alias("old"), F.least(out, "near").alias("new"))
        told = staged(told, "told")
        offers = told.select("node", "new").union(told.where("new < old").select(F.col("old").alias("node"), "new"))
        # Staged, so that the join below reads plain tables on both sides and hot roots can be split at run time.
        best = staged(offers.groupBy("node").agg(F.min("new").alias("new")), "best")
        hop = best.select(F.col("node").alias("new"), F.col("new").alias("jump"))
        after = best.join(hop, "new", "left").select("node", F.least("new", F.coalesce("jump", "new")).alias(out))
        after = staged(after, "roots")
        changed = after.join(state.select("node", F.col(out).alias("was")), "node").where(F.col(out) != F.col("was")).limit(1).count()
        discard(told, best, state)
        state = after
        if not changed:
            discard(both)
            return state


def verify(bodies: list[bytes], weight: np.ndarray, sides: np.ndarray, similarity: tuple[int, int] = SIMILARITY, found_by=None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Links (weighted by copies) and smallest connected position of each text of a tile, and the links they stand for:
    each counts as one over ``found_by`` of its similarity.

    ``sides``: 0 for a tile of one block (all pairs inside), else 1 and 2 for the two blocks (only pairs across).
    Common shingles are counted exactly, by products of incidence matrices over slices of the shingles that two texts share.
    """
    m = len(bodies)
    hashes, edges = shingles_of(bodies)
    owner = np.repeat(np.arange(m), np.diff(edges))
    order = np.lexsort((owner, hashes))
    hashes, owner = hashes[order], owner[order]
    fresh = np.ones(len(hashes), bool)
    fresh[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    hashes, owner = hashes[fresh], owner[fresh]
    size = np.bincount(owner, minlength=m)
    new = np.ones(len(hashes), bool)
    new[1:] = hashes[1:] != hashes[:-1]
    column = np.cumsum(new) - 1
    shared = np.bincount(column)[column] > 1 if len(column) else np.zeros(0, bool)
    owner, column = owner[shared], column[shared]
    _, column = np.unique(column, return_inverse=True)
    common = np.zeros((m, m), np.float32)
    step = max(1, 4_000_000 // max(1, m))
    cuts = np.searchsorted(column, np.arange(0, (column[-1] if len(column) else -1) + 1 + step, step))
    for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
        if hi > lo:
            base = column[lo]
            block = np.zeros((m, int(column[hi - 1] - base) + 1), np.float32)
            block[owner[lo:hi], column[lo:hi] - base] = 1
            common += block @ block.T
    common = common.astype("i8")
    union = size[:, None] + size[None, :] - common
    linked = (common * similarity[1] >= union * similarity[0]) & (union > 0)
    np.fill_diagonal(linked, False)
    if sides.any():
        linked &= sides[:, None] != sides[None, :]
    links = linked @ weight
    likely = found_by(common / np.maximum(union, 1)) if found_by else 1.0
    stand = np.where(linked, 1.0 / np.maximum(likely, 1e-9), 0.0).sum(axis=1)
    pairs = np.count_nonzero(linked, axis=1)
    low = np.arange(m)
    while True:
        near = np.minimum(low, np.where(linked, low[None, :], m).min(axis=1)) if m else low
        near = near[near]
        if (near == low).all():
            return links, low, np.stack([pairs, stand])
        low = near


def _tiles(similarity: tuple[int, int], found_by):
    """Reads rows sorted by tile, holds one tile at a time, and returns one row per text and tile."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        current = None
        out: list[tuple] = []

        def close() -> None:
            seen: dict[bytes, tuple] = {}
            for r in held:
                seen.setdefault(r[1], r)  # repeated rows of one text
            rows = sorted(seen.values(), key=lambda r: r[1])
            weight = np.array([r[2] for r in rows], "i8")
            sides = np.array([r[3] for r in rows], "i8")
            links, low, (pairs, stand) = verify([r[4] for r in rows], weight, sides, similarity, found_by)
            out.extend((rows[i][1], int(links[i]), rows[low[i]][1], int(pairs[i]), float(stand[i])) for i in range(len(rows)))

        def emit() -> pa.RecordBatch:
            kinds = (pa.binary(), pa.int64(), pa.binary(), pa.int64(), pa.float64())
            batch = pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], k) for i, k in enumerate(kinds)], ["digest", "links", "near", "pairs", "stand"])
            out.clear()
            return batch

        for batch in batches:
            columns = [batch.column(i).cast(pa.binary()).to_pylist() if i == 4 else batch.column(i).to_pylist() for i in range(batch.num_columns)]
            for row in zip(*columns, strict=True):
                if row[0] != current:
                    if held:
                        close()
                    held, current = [], row[0]
                held.append(row)
                if len(out) >= 4096:
                    yield emit()
        if held:
            close()
        yield emit()

    return run


def _candidates(signed: DataFrame, trees: int, max_depth: int, depth: int) -> DataFrame:
    """``node, root``: candidate components of the forest at that depth (only texts with a candidate)."""
    nodes = nodes_of(signed, trees, max_depth, depth)
    shared = nodes.groupBy("node").agg(F.min("digest").alias("low"), F.max("digest").alias("high")).where("low <> high").select("node", "low")
    stars = nodes.join(shared, "node").where("digest <> low").select("digest", "low").distinct()
    return components(stars, "digest", "low")


def _verified(docs: DataFrame, id_col: str, text: str, member: DataFrame, texts: DataFrame, tile: int, similarity: tuple[int, int], found_by) -> DataFrame:
    """One row per text and tile of the components in ``member``, staged."""
    several = member.groupBy("root").agg(F.count("*").alias("n")).where(F.col("n") > tile).select("root", F.ceil(F.col("n") / tile).cast("int").alias("blocks"))
    # A large component's members lie under as many keys as there are salts, so no task gets one whole.
    salt = F.pmod(F.xxhash64(F.lit(3), "digest"), F.lit(SALTS)).cast("int")
    several = several.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    sized = member.withColumn("salt", salt).join(several, ["root", "salt"], "left").select("root", "digest", F.coalesce("blocks", F.lit(1)).alias("blocks"))
    placed = staged(sized.join(texts, "digest"), "placed")
    # The text of one row per digest; ids and digests together name it even where ids repeat.
    bodies = docs.select(F.col(id_col).alias("_id"), F.unhex(F.md5(text)).alias("_digest"), F.col(text).alias("_text"))
    # By shuffle at every size: the members grow with the corpus.
    bodies = placed.join(bodies.hint("merge"), (F.col("first").eqNullSafe(F.col("_id"))) & (F.col("digest") == F.col("_digest")))
    block = F.pmod(F.xxhash64("digest"), F.col("blocks")).cast("int")
    lone = F.col("blocks") == 1
    bodies = bodies.withColumn("_b", block)
    spread = F.when(lone, F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), F.col("blocks") - 1))
    bodies = bodies.select("digest", "copies", "root", "_b", "_text", F.explode(spread).alias("_o"))
    low, high = F.least("_b", "_o"), F.greatest("_b", "_o")
    key = F.concat(F.col("root"), F.lit(":"), low, F.lit(":"), high)
    side = F.when(F.col("_b") == F.col("_o"), 0).when(F.col("_b") < F.col("_o"), 1).otherwise(2)
    dealt = bodies.select(key.cast("binary").alias("tile"), "digest", "copies", side.cast("int").alias("side"), F.col("_text").alias("body"))
    dealt = dealt.repartitionByRange("tile").sortWithinPartitions("tile", "digest")
    found = staged(dealt.mapInArrow(_tiles(similarity, found_by), "digest binary, links bigint, near binary, pairs bigint, stand double"), "links")
    discard(placed)
    return found


def join_near(docs: DataFrame, id_col: str = "doc_id", text: str = "text", trees: int = 24, max_depth: int = 8, recall: float = 0.999,
              measured_recall: float = 0.9995, similarity: tuple[int, int] = SIMILARITY, tile: int = 256) -> DataFrame:
    """``id, class_id, n_links`` for every row of ``docs``."""
    signed = signatures(docs, id_col, text, trees, max_depth)
    texts = signed.where("digest is not null").groupBy("digest").agg(F.min(id_col).alias("first"), F.count("*").alias("copies"))
    texts = staged(texts, "texts")
    least, depth = similarity[0] / similarity[1], max_depth
    while depth > 1 and meeting(least, trees, depth) < recall:
        depth -= 1  # no data are needed to see that a pair at the threshold would be missed too often
    member, found = None, None
    while True:
        kept = _candidates(signed, trees, max_depth, depth)
        grown = odd = kept.withColumnRenamed("node", "digest")
        if member is not None:  # components that shorter prefixes have not changed stay verified
            sizes = lambda m, n: m.groupBy("root").agg(F.count("*").alias(n))
            same = staged(sizes(grown, "n").join(sizes(member, "was"), "root").where("n = was").select("root"), "same")
            odd = grown.join(same, "root", "left_anti")
            found = found.join(grown.join(same, "root", "left_semi").select("digest"), "digest", "left_semi")
        fresh = _verified(docs, id_col, text, odd, texts, tile, similarity, lambda s, d=depth: meeting(s, trees, d))
        found = fresh if found is None else staged(found.unionByName(fresh), "links")
        seen = found.agg(F.sum("pairs").alias("links"), F.sum("stand").alias("stand")).first()
        if depth == 1 or not seen["links"] or seen["links"] >= measured_recall * seen["stand"]:
            break
        member, depth = grown, depth - 1
    links = found.groupBy("digest").agg(F.sum("links").alias("links"))
    tied = components(found.where("digest <> near"), "digest", "near")
    joined = tied.withColumnRenamed("node", "digest")
    first = staged(joined.join(texts.select("digest", "first"), "digest").groupBy("root").agg(F.min("first").alias("class_id"), F.count("*").alias("n")), "first")
    # Large classes under salted keys, as above; what is left has no hot root.
    large = first.where(F.col("n") > tile).select("root", "class_id", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    marked = staged(joined.withColumn("salt", F.pmod(F.xxhash64(F.lit(3), "digest"), F.lit(SALTS)).cast("int")).join(large, ["root", "salt"], "left").select("root", "digest", "class_id"), "marked")
    small = marked.where("class_id is null").select("root", "digest").join(first.where(F.col("n") <= tile).select("root", "class_id"), "root")
    classes = marked.where("class_id is not null").select("digest", "class_id").unionByName(small.select("digest", "class_id"))
    per_text = texts.join(links, "digest", "left").join(classes, "digest", "left")
    per_text = per_text.select(F.col("digest").alias("_digest"), F.coalesce("class_id", "first").alias("class_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    per_text = staged(per_text, "classes")
    discard(kept, texts, tied, first, marked)
    rows = signed.select(id_col, "digest").join(per_text, F.col("digest") == F.col("_digest"), "left")
    return rows.select(id_col, F.when(F.col("digest").isNull(), F.col(id_col)).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), "digest")


def keep_first(docs: DataFrame, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """One document of each class stays, whole and with all its columns: one with the smallest id of the class, and among
    those the one with the smallest digest.  Every row with a null text stays.

    Rows are named by id and digest.  Where several rows share both, one of them stays; those rows alone are gathered by
    key, all others are only marked.
    """
    columns = docs.columns
    found = staged(join_near(docs, id_col, text, **options), "near")
    first = found.where(F.col("digest").isNotNull() & F.col(id_col).eqNullSafe(F.col("class_id")))
    kept = first.groupBy("class_id").agg(F.min("digest").alias("_digest")).withColumnRenamed("class_id", "_first")
    same = first.groupBy(F.col("class_id").alias("_c"), F.col("digest").alias("_d")).agg(F.count("*").alias("_n"))
    kept = staged(kept.join(same, F.col("_first").eqNullSafe(F.col("_c")) & (F.col("_digest") == F.col("_d"))).select("_first", "_digest", "_n"), "kept")
    boxed = docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("_row"))
    body, name = F.col("_row")[text], F.col("_row")[id_col]
    named = lambda k: boxed.join(k, (name.eqNullSafe(F.col("_first"))) & (F.unhex(F.md5(body)) == F.col("_digest")))
    alone, several = named(kept.where("_n = 1")).select("_row"), named(kept.where("_n > 1")).dropDuplicates(["_first", "_digest"]).select("_row")
    rows = alone.unionByName(several).unionByName(boxed.where(body.isNull()))
    return rows.select(*[F.col("_row")[c].alias(c) for c in columns])
