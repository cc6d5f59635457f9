"""SimHash fingerprints, linked through the anchors of a covering code.

Two fingerprints with at most two different bits have a 32-bit half with at most one. For each half the anchors are the
words of the [31,26] Hamming code on its low bits with any top bit: every half lies within 1 of its nearest anchor (the
covering radius), so a half within 1 of it lies within 2 (radius plus threshold) of that same anchor. Each fingerprint
has one home anchor a half and goes to all anchors within 2, at most 17; pairs are compared per anchor, home against
all. Where an anchor is home to very many fingerprints, those at it are linked through midpoints instead: two words are
within 2 bits just if a word lies within one bit of both, and at most 65 fingerprints share such a word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tierfold.llm.common import cut, uncut
from tierfold.llm.graph import components
from tierfold.llm.lines import lines_of

#: MinHash bands and rows of a band, for candidates beyond 2 bits: a pair of similarity 0.8 shares a band with 0.9996.
BANDS, BAND_ROWS = 20, 5
#: Groups of a band up to this size are compared in full, larger ones with their most central member and then in rounds.
SMALL_GROUP = 16
#: Of the 100 MinHash values of two texts four bits each are kept as a sketch; texts of similarity 0.8 differ in 19 of them, and
#: in more than this many once in some millions.
MISMATCHES = 39
#: Bits of a set's parity map for each of its shingles, at least.
PARITY_BITS = 8
NO_ID = 1 << 62
#: Fingerprints at home at one anchor from which they are linked through midpoints.
HOT_ANCHOR = 128
LOW32 = 0xFFFFFFFF


def shingle_hashes(text: str | None, size: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of `size` words of the A-Z-lowered text, repeats included; fewer words: of them all."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []  # bytes: only A-Z, only ASCII space
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= size:
        runs = [b" ".join(words)]
    else:
        runs = list(map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False)))
    digest = xxhash.xxh64_intdigest
    return np.array([digest(r, 42) for r in runs], np.uint64)


def fingerprint(hashes: np.ndarray) -> int:
    """A bit is 1 if it is set in over half the hashes; 0 for none."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 15):
        ones += np.unpackbits(hashes[at : at + (1 << 15)].astype(">u8").view(np.uint8)).reshape(-1, 64).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes)).tobytes(), "big")


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 3) -> DataFrame:
    """(id, fp): a signed 64-bit fingerprint for each row. Null and empty texts have fingerprint 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [fingerprint(shingle_hashes(t.as_py(), size)) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.array(found, np.uint64).view(np.int64))], [id_col, "fp"])

    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, fp bigint")


def ball_masks() -> list[list[int]]:
    """By syndrome of a half: what to flip for each anchor within 2; the nearest anchor first."""
    top = 1 << 31
    out = [[0, top]]
    for s in range(1, 32):
        one = 1 << (s - 1)
        out.append([one, one | top] + [1 << (i - 1) | 1 << ((i ^ s) - 1) for i in range(1, 32) if i < i ^ s])
    return out


def anchors(fps: DataFrame) -> DataFrame:
    """(half, anchor, fp, home) of distinct fingerprints: all anchors within covering radius plus threshold."""
    syndrome = "0"
    for k in range(5):
        checks = sum(1 << (i - 1) for i in range(1, 32) if i >> k & 1)
        syndrome += f" + ((bit_count(h & {checks}L) & 1) << {k})"
    masks = "array(" + ",".join("array(" + ",".join(f"{m}L" for m in row) + ")" for row in ball_masks()) + ")"
    halves = fps.select("fp", F.expr(f"posexplode(array(fp & {LOW32}L, shiftrightunsigned(fp, 32)))").alias("half", "h"))
    placed = halves.select("fp", "half", "h", F.expr(f"element_at({masks}, {syndrome} + 1)").alias("masks"))
    return placed.select("half", "fp", "h", F.posexplode("masks").alias("k", "mask")).select("half", F.expr("h ^ mask").alias("anchor"), "fp", (F.col("k") == 0).alias("home"))


def through_midpoints(fps: DataFrame) -> DataFrame:
    """(a, b): edges that join all fingerprints with at most 2 different bits into the same components."""
    points = fps.select("fp", F.expr("explode(concat(array(fp), transform(sequence(0, 63), i -> fp ^ shiftleft(1L, i))))").alias("point"))
    near = points.groupBy("point").agg(F.collect_set("fp").alias("all")).where(F.size("all") > 1)  # 65 at most
    return near.select(F.array_min("all").alias("a"), F.explode("all").alias("b")).where("a <> b")


def linked(fps: DataFrame, hot: int = HOT_ANCHOR) -> DataFrame:
    """(a, b): edges of distinct fingerprints (column fp) that make the components of "at most 2 bits differ"."""
    placed = anchors(fps)
    homes = placed.where("home")
    crowded = cut(homes.groupBy("half", "anchor").count().where(F.col("count") > hot).select("half", "anchor"), "crowded")
    near = placed.select("half", "anchor", F.col("fp").alias("b"))
    calm = homes if crowded.isEmpty() else homes.join(crowded.hint("merge"), ["half", "anchor"], "left_anti")
    pairs = calm.select("half", "anchor", F.col("fp").alias("a")).join(near.hint("merge"), ["half", "anchor"]).where("a <> b AND bit_count(a ^ b) <= 2").select("a", "b")
    if crowded.isEmpty():
        return pairs
    members = placed.join(crowded.hint("merge"), ["half", "anchor"], "left_semi").select("fp").distinct()
    return pairs.union(through_midpoints(members))


def cluster_fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 3, hot: int = HOT_ANCHOR) -> DataFrame:
    """One row per input row: id, fingerprint (16 hex digits), component_id (the smallest id reachable by links).

    Rows link where their fingerprints differ in 2 bits or fewer. Null and empty texts have fingerprint zero and link
    like any other. Rows with equal fingerprints are one node, so that copies make no pairs; a null id counts for no
    minimum (a component of only null ids has a null component_id). Repeated rows stay; other columns are not carried.
    Tables that grow with the documents are joined by merge: none is broadcast, as the driver would hold it.
    """
    rows = cut(fingerprints(df, id_col, text_col, size).select(F.col(id_col).alias("id"), "fp"), "fingerprints")
    nodes = cut(rows.groupBy("fp").agg(F.min("id").alias("first")), "nodes")
    roots = components(linked(nodes.select("fp"), hot)).withColumnRenamed("node", "fp")
    named = nodes.join(roots.hint("merge"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    smallest = named.groupBy("root").agg(F.min("first").alias("component_id"))
    names = cut(named.join(smallest.hint("merge"), "root").select("fp", "component_id"), "names")
    uncut(nodes)
    return rows.join(names.hint("merge"), "fp").select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def _multipliers() -> tuple[np.ndarray, np.ndarray]:
    digest = [xxhash.xxh64_intdigest(str(i), 99) for i in range(2 * BANDS * BAND_ROWS)]
    return np.array(digest[::2], np.uint64) | np.uint64(1), np.array(digest[1::2], np.uint64)


def least_hashes(hashes: np.ndarray, multipliers: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """The MinHash values of a set."""
    least = np.full(BANDS * BAND_ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(hashes), 4096):
        part = hashes[at : at + 4096, None] * multipliers[0] + multipliers[1]
        np.minimum(least, part.min(axis=0), out=least)
    return least


def band_values(least: np.ndarray) -> list[int]:
    """A signed 64-bit value for each band."""
    return [xxhash.xxh64_intdigest(row.tobytes()) - (1 << 63) for row in least.reshape(BANDS, BAND_ROWS)]


def sketch_of(least: np.ndarray) -> list[int]:
    """Four bits of each MinHash value, sixteen to a signed 64-bit number."""
    bits = np.zeros(-(-len(least) // 16) * 16, np.uint64)
    # The low bits of a product with an odd number hardly mix; those in the middle do.
    bits[: len(least)] = least >> np.uint64(28) & np.uint64(15)
    return (bits.reshape(-1, 16) << (np.arange(16, dtype=np.uint64) * np.uint64(4))).sum(axis=1, dtype=np.uint64).view(np.int64).tolist()


def mismatches(a: str, b: str) -> str:
    """SQL: in how many of their fours of bits the sketches in columns a and b differ. Array functions are not compiled into the
    join's loop, which keeps that small: spelled out, executors took twice the memory."""
    two = "((x ^ y) | shiftrightunsigned(x ^ y, 1))"
    four = f"bit_count(({two} | shiftrightunsigned({two}, 2)) & {0x1111111111111111}L)"
    return f"aggregate(zip_with({a}, {b}, (x, y) -> {four}), 0, (s, n) -> s + n)"


def parity_map(hashes: np.ndarray) -> np.ndarray:
    """One bit a bucket of hashes: whether the set has an odd number of them there. Words are a power of two."""
    words = 1 << max(0, (PARITY_BITS * len(hashes) - 1).bit_length() - 6)
    mixed = hashes * np.uint64(0x9E3779B97F4A7C15)
    out = np.zeros(words, np.uint64)
    np.bitwise_xor.at(out, (mixed >> np.uint64(32)) & np.uint64(words - 1), np.uint64(1) << (mixed >> np.uint64(58)))
    return out.view(np.int64)


def parity_maps(sets: DataFrame) -> DataFrame:
    """(node, n, odd) from sets (node, n, s)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            odd = [parity_map(s.values.to_numpy(zero_copy_only=False).view(np.uint64)) for s in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(odd, pa.list_(pa.int64()))], ["node", "n", "odd"])

    return sets.select("node", "n", "s").mapInArrow(run, "node bigint, n int, odd array<bigint>")


def unequal_parities(a: str, b: str) -> str:
    """SQL: in how many bits the parity maps in columns a and b differ, at most the number of hashes that only one set has. A map
    of twice as many words is folded first; where sizes differ by more the result is null or means nothing."""
    fold = lambda x, y: f"IF(size({x}) > size({y}), zip_with(slice({x}, 1, size({y})), slice({x}, size({y}) + 1, size({y})), (p, q) -> p ^ q), {x})"
    return f"aggregate(zip_with({fold(a, b)}, {fold(b, a)}, (x, y) -> bit_count(x ^ y)), 0, (s, n) -> s + n)"


def line_hashes(text: str) -> Column:
    """Hashes of the different lines of a text, in the order of the lines; none for null."""
    return F.array_distinct(F.transform(F.array_remove(lines_of(F.coalesce(F.col(text), F.lit(""))), ""), lambda x: F.xxhash64(x)))


def signatures(texts: DataFrame, size: int, with_lines: bool = False) -> DataFrame:
    """(node, copy, fp, bands, sketch) for texts (node, text): copy is a digest of the words; no words, no bands. With lines also
    hashes of the different lines."""
    multipliers = _multipliers()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for t in batch.column(1):
                text = t.as_py()
                hashes = shingle_hashes(text, size)
                words = b" ".join(text.encode("utf-8", "surrogatepass").lower().split()) if text else b""
                least = least_hashes(np.unique(hashes), multipliers)
                rows.append((xxhash.xxh3_128_digest(words), fingerprint(hashes), band_values(least) if len(hashes) else [], sketch_of(least)))
            copies, fps, bands, sketches = zip(*rows, strict=True) if rows else ([], [], [], [])
            made = [pa.array(copies, pa.binary()), pa.array(np.array(fps, np.uint64).view(np.int64)), pa.array(bands, pa.list_(pa.int64())), pa.array(sketches, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *made, *batch.columns[2:]], ["node", "copy", "fp", "bands", "sketch", "lines"][: 5 + with_lines])

    asked = texts.select("node", "text", *[line_hashes("text").alias("lines")] * with_lines)
    return asked.mapInArrow(run, "node bigint, copy binary, fp bigint, bands array<bigint>, sketch array<bigint>" + ", lines array<bigint>" * with_lines)


def node_of(id_col: str, text_col: str):
    return F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID) + F.xxhash64(text_col).bitwiseAND(NO_ID - 1))


def ordered(pairs: DataFrame) -> DataFrame:
    """Distinct (a, b) with a < b."""
    return pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def candidate_pairs(uniq: DataFrame, scratch: list[DataFrame]) -> tuple[DataFrame, DataFrame | None]:
    """(a, b) of nodes that may be similar: links of at most 2 bits between fingerprints, members of small groups of a band,
    and members of large ones with their center; and the large groups (band, v, center, node), for later_pairs, or None.

    Where uniq has the column changed, it is the second look at texts that have lost lines: bands alone give candidates then,
    and a group without a changed node is left out, as its members are known to be unlike."""
    again = "changed" in uniq.columns
    if not again:
        heads = cut(uniq.groupBy("fp").agg(F.min("node").alias("head")), "heads")
        scratch.append(heads)
        same = uniq.join(heads, "fp").select(F.col("head").alias("a"), F.col("node").alias("b"))
        near = linked(heads.select("fp")).join(heads.select(F.col("fp").alias("a"), F.col("head").alias("ha")), "a").join(heads.select(F.col("fp").alias("b"), F.col("head").alias("hb")), "b")
    changed = "changed" if again else F.lit(True).alias("changed")
    banded = uniq.select("node", changed, F.posexplode("bands").alias("band", "v"))
    groups = cut(banded.groupBy("band", "v").agg(F.count(F.lit(1)).alias("n"), F.max("changed").alias("any")).where("n > 1 AND any").drop("any"), "groups")
    members = cut(banded.drop("changed").join(groups, ["band", "v"]), "members")
    scratch += [groups, members]
    small = members.where(F.col("n") <= SMALL_GROUP)
    paired = small.select("band", "v", F.col("node").alias("a")).join(small.select("band", "v", F.col("node").alias("b")), ["band", "v"]).where("a < b").select("a", "b")
    pairs = paired if again else same.union(near.select("ha", "hb")).union(paired)
    if groups.where(F.col("n") > SMALL_GROUP).isEmpty():
        return ordered(pairs), None
    # A member near the middle of a large group shares most of the group's bands: the sum of its groups' sizes is largest.
    central = members.groupBy("node").agg(F.sum("n").alias("weight"))
    large = members.where(F.col("n") > SMALL_GROUP)
    centers = large.join(central, "node").groupBy("band", "v").agg(F.max(F.struct("weight", "node"))["node"].alias("center"))
    starred = cut(large.join(centers, ["band", "v"]).select("band", "v", "center", "node"), "starred")
    scratch.append(starred)
    return ordered(pairs.union(starred.select("center", "node"))), starred


def shingle_sets(texts: list[tuple[DataFrame, DataFrame | None]], pairs: DataFrame, size: int) -> DataFrame:
    """(node, n, s): the sets of shingle hashes of the nodes of pairs. texts: (node, text), and the nodes it counts for (None: all)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [np.unique(shingle_hashes(t.as_py(), size)).view(np.int64) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in sets], pa.int32()), pa.array(sets, pa.list_(pa.int64()))], ["node", "n", "s"])

    needed = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    found = None
    for rows, nodes in texts:
        asked = needed if nodes is None else needed.join(nodes, "node", "left_semi")
        # Texts meet nodes by shuffle at every size, here and at the end, so that the plan does not turn on how many there are.
        part = rows.select("node", "text").join(asked.hint("merge"), "node", "left_semi")
        found = part if found is None else found.union(part)
    return found.mapInArrow(run, "node bigint, n int, s array<bigint>").groupBy("node").agg(F.min(F.struct("n", "s")).alias("x")).select("node", "x.n", "x.s")


def compared(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(a, b, likeness, alike): the Jaccard similarity of the sets of each pair, and whether it reaches `similarity`."""
    sides = [sets.select(F.col("node").alias(x), F.col("n").alias(f"n{x}"), F.col("s").alias(f"s{x}")) for x in "ab"]
    shared = F.size(F.array_intersect("sa", "sb")).alias("shared")
    both = pairs.join(sides[0], "a").join(sides[1], "b").select("a", "b", shared, (F.col("na") + F.col("nb")).alias("total"))
    union = F.col("total") - F.col("shared")
    return both.select("a", "b", (F.col("shared") / union).alias("likeness"), (F.col("shared") >= similarity * union).alias("alike"))


def placed_members(starred: DataFrame, scores: DataFrame, sets: DataFrame, uniq: DataFrame) -> DataFrame:
    """The large groups' members (band, v, node, n, odd, sketch) with far, their Jaccard distance from the group's center."""
    keyed = starred.select("band", "v", "center", "node", F.least("center", "node").alias("a"), F.greatest("center", "node").alias("b"))
    far = F.when(F.col("center") == F.col("node"), F.lit(0.0)).otherwise(1 - F.col("likeness")).alias("far")
    maps = parity_maps(sets.join(starred.select("node").distinct().hint("merge"), "node", "left_semi"))
    return keyed.join(scores.select("a", "b", "likeness"), ["a", "b"], "left").select("band", "v", "node", far).join(maps, "node").join(uniq.select("node", "sketch"), "node")


def later_pairs(members: DataFrame, roots: DataFrame, settled: DataFrame | None, done: DataFrame, most: int, similarity: float) -> tuple[DataFrame, tuple[DataFrame, DataFrame]]:
    """(pairs, chosen): for each large group that is more than one component, up to `most` members outside its largest one,
    not settled before, are chosen and paired with all its members of other components.

    A pair whose sizes, distances from the center, sketches or parity maps differ too much for `similarity` is left out within
    the join: the Jaccard distance keeps the triangle inequality, and sets of that similarity share all but a share of their
    hashes, so that few parities differ. Hardly a pair is left then that is not similar. What is chosen is settled thereby, so that where nothing is chosen nothing is left.
    """
    rooted = members.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    parts = rooted.groupBy("band", "v", "root").agg(F.count(F.lit(1)).alias("k"))
    mixed = parts.groupBy("band", "v").agg(F.max(F.struct("k", "root"))["root"].alias("main"), F.count(F.lit(1)).alias("parts")).where("parts > 1")
    outer = rooted.join(mixed.select("band", "v", "main"), ["band", "v"]).where("root <> main")
    if settled is not None:
        outer = outer.join(settled, ["band", "v", "node"], "left_anti")
    rank = F.row_number().over(Window.partitionBy("band", "v").orderBy("far", "node"))
    chosen = cut(outer.withColumn("rank", rank).where(F.col("rank") <= most).drop("rank", "main"), "chosen")
    left = chosen.select("band", "v", *(F.col(c).alias(f"{c}1") for c in ("node", "n", "far", "root", "sketch", "odd")))
    near = F.abs(F.col("far") - F.col("far1")) <= 1 - similarity + 1e-9
    sized = F.least("n", "n1") >= (similarity - 1e-9) * F.greatest("n", "n1")
    own = (1 - similarity) / (1 + similarity) * (F.col("n") + F.col("n1")) + 1e-6  # hashes that only one of two sets has
    like = (F.expr(mismatches("sketch", "sketch1")) <= MISMATCHES) & (F.expr(unequal_parities("odd", "odd1")) <= own)
    met = rooted.join(left, ["band", "v"]).where((F.col("root") != F.col("root1")) & near & sized & like)
    return ordered(met.select(F.col("node1").alias("a"), F.col("node").alias("b"))).join(done.select("a", "b"), ["a", "b"], "left_anti"), (chosen, chosen.select("band", "v", "node"))


def similar_components(texts: list[tuple[DataFrame, DataFrame | None]], uniq: DataFrame, size: int, similarity: float) -> DataFrame:
    """(node, root) of the nodes that are linked with others by candidate pairs of at least `similarity`. texts as in shingle_sets.

    Large groups of a band are not paired in full. All members meet the center; those that it does not bring together are
    compared in rounds of four times as many each, until no group holds a member that has not met all of other components.
    """
    scratch: list[DataFrame] = []

    def held(df: DataFrame, name: str) -> DataFrame:
        scratch.append(cut(df, name))
        return scratch[-1]

    found, starred = candidate_pairs(uniq, scratch)
    pairs = held(found, "pairs")
    sets = held(shingle_sets(texts, pairs, size), "sets")
    scores = held(compared(pairs, sets, similarity), "scores")
    links = scores.where("alike").select("a", "b")
    roots = components(links)
    if starred is None:
        uncut(*scratch)
        return roots
    members = held(placed_members(starred, scores, sets, uniq), "members")
    settled, done, most = None, scores.select("a", "b"), SMALL_GROUP
    while True:
        more, chosen = later_pairs(members, roots, settled, done, most, similarity)
        scratch.append(chosen[0])
        if chosen[0].isEmpty():
            uncut(*scratch)
            return roots
        scores = held(compared(held(more, "pairs"), sets, similarity), "scores")
        joined = scores.where("alike").select("a", "b")
        if not joined.isEmpty():
            links = links.union(joined)
            before, roots = roots, components(links)
            uncut(before)
        settled = chosen[1] if settled is None else settled.union(chosen[1])
        done, most = done.union(scores.select("a", "b")), 4 * most


def class_heads(texts: list[tuple[DataFrame, DataFrame | None]], sigs: DataFrame, size: int, similarity: float) -> DataFrame:
    """(node): the least node of each group of copies and near copies. sigs: node, copy, fp, bands, and changed where known."""
    firsts = sigs.groupBy("copy").agg(F.min("node").alias("node"))
    uniq = cut(sigs.join(firsts, ["copy", "node"]).dropDuplicates(["node"]), "uniq")
    roots = similar_components(texts, uniq, size, similarity)
    gone = roots.join(roots.groupBy("root").agg(F.min("node").alias("least")), "root").where("node <> least").select("node")
    heads = cut(uniq.select("node").join(gone, "node", "left_anti"), "heads")
    uncut(uniq, roots)
    return heads


def drop_near_copies(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, similarity: float = 0.8, before: DataFrame | None = None) -> DataFrame:
    """df without near copies: of each group linked by similarity of shingle sets, the row with the smallest id stays.

    Candidates are fingerprints linked through anchors and, as texts of similarity 0.8 differ in some ten of 64 bits, groups
    of equal MinHash bands, whatever their size; each candidate pair is verified on its sets of `size`-word shingles. Texts of the same
    words (A-Z lowered, ASCII space apart) are copies, empty and null ones among them. Ids are integers below 2^62; null
    ids come last, by their texts. Rows of one id are one document: one of them stays. All columns are carried.

    before (id_col, text_col) has the texts as they were before lines were taken out of them: what makes two documents
    near copies has often gone from one of them by then. Documents are then grouped by those texts first, and what stays
    by the texts of df. A row of `before` counts only for a document of its id whose lines are all among its own; other
    documents count with the text that they have. Of several rows of one id the one with the least line hashes finds candidates,
    and the smallest set of shingles is compared.
    """
    rows = df.withColumn("_node", node_of(id_col, text_col))
    texts = rows.select(F.col("_node").alias("node"), F.col(text_col).alias("text"))
    sigs = cut(signatures(texts, size, before is not None), "signatures")
    if before is None:
        kept = class_heads([(texts, None)], sigs, size, similarity)
    else:
        whole = before.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("node"), F.col(text_col).alias("text"))
        first = cut(signatures(whole, size, True).groupBy("node").agg(F.min(F.struct("lines", "copy", "fp", "bands", "sketch")).alias("w")), "signatures")
        met = sigs.join(first.hint("merge"), "node", "left")
        mine = F.expr("w IS NOT NULL AND w.copy <> copy AND size(array_except(lines, w.lines)) = 0")
        either = lambda c: F.when(F.col("changed"), F.col(f"w.{c}")).otherwise(F.col(c)).alias(c)
        both = cut(met.withColumn("changed", mine).select("node", "changed", *map(either, ("copy", "fp", "bands", "sketch"))), "signatures")
        cut_short = cut(both.where("changed").select("node").distinct(), "changed")
        as_it_is = both.where("NOT changed").select("node").distinct()
        heads = class_heads([(whole, cut_short), (texts, as_it_is)], both.drop("changed"), size, similarity)
        later = sigs.drop("lines").join(heads, "node", "left_semi").join(cut_short.withColumn("changed", F.lit(True)), "node", "left").withColumn("changed", F.coalesce("changed", F.lit(False)))
        later = cut(later, "signatures")
        kept = class_heads([(texts, None)], later, size, similarity)
        uncut(first, both, cut_short, heads, later)
    out = rows.join(kept.withColumnRenamed("node", "_node").hint("merge"), "_node", "left_semi")
    if not sigs.groupBy("node").count().where("count > 1").isEmpty():
        out = out.dropDuplicates(["_node"])
    uncut(sigs)
    return out.select(*df.columns)
