"""Resolved recipes, flat and as trees, and who may see which file."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def segment_fp(members: str = "members") -> Column:
    """Fingerprint of a segment: of its children's fingerprints in order. members: array of (pos, fp)."""
    return F.sha2(F.array_join(F.transform(F.array_sort(F.col(members)), lambda m: F.lower(F.hex(m["fp"]))), ""), 256)


def resolve_tree(recipe: DataFrame, fanout: int) -> tuple[DataFrame, DataFrame]:
    """(roots, segments): runs of `fanout` entries become segments, each different one stored once.

    roots: file_id, seg_no, seg_fp. segments: seg_fp, pos, fp. A group is at most `fanout` entries.
    """
    grouped = recipe.groupBy("file_id", F.expr(f"block_no div {fanout}").alias("seg_no")).agg(F.collect_list(F.struct((F.col("block_no") % fanout).alias("pos"), "fp")).alias("members"))
    roots = grouped.withColumn("seg_fp", segment_fp())
    segments = roots.groupBy("seg_fp").agg(F.min(F.array_sort("members")).alias("members")).select("seg_fp", F.explode("members").alias("m")).select("seg_fp", "m.pos", "m.fp")
    return roots.select("file_id", "seg_no", "seg_fp"), segments


def expand_tree(roots: DataFrame, segments: DataFrame, fanout: int) -> DataFrame:
    """The flat recipe of a tree: file_id, block_no, fp."""
    return roots.join(segments, "seg_fp").select("file_id", (F.col("seg_no") * fanout + F.col("pos")).cast("int").alias("block_no"), "fp")


def expand_levels(roots: DataFrame, edges: DataFrame, max_depth: int) -> DataFrame:
    """(root, leaf) of a block graph by at most max_depth joins. roots: root; edges: parent, child. Leaves have no children."""
    cur, done = roots.select("root", F.col("root").alias("node")), None
    for _ in range(max_depth):
        step = cur.join(edges, cur["node"] == edges["parent"], "left")
        leaves = step.where("child is null").select("root", F.col("node").alias("leaf"))
        done = leaves if done is None else done.union(leaves)
        cur = step.where("child is not null").select("root", F.col("child").alias("node"))
    return done.distinct()


def attach_fingerprints(resolved: DataFrame, index: DataFrame) -> DataFrame:
    """A resolved recipe with the fingerprints of its addresses (system_id, ordinal, offset)."""
    return resolved.drop("fp").join(index.select("system_id", "ordinal", "offset", "fp"), ["system_id", "ordinal", "offset"])


def strip_fingerprints(resolved: DataFrame) -> DataFrame:
    return resolved.drop("fp")


def object_key(system: str = "system_id", path: str = "path") -> Column:
    """The key of a file in the object store."""
    return F.concat_ws("/", system, path)


def list_prefix(manifest: DataFrame, prefix: str) -> DataFrame:
    return manifest.withColumn("object_key", object_key()).where(F.col("object_key").startswith(prefix))


def visible_files(manifest: DataFrame, acl: DataFrame, principal: str) -> DataFrame:
    """Files whose system the principal may read. acl: principal, system_id."""
    return manifest.join(acl.where(F.col("principal") == principal).select("system_id"), "system_id", "left_semi")
