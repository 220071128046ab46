"""SimHash near-dedup: fingerprints linked within a Hamming radius through pivot distance tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upaths.llm import simhash_kernels as K
from upaths.llm.common import materialize, release, ship, table
from upaths.llm.components import components

ship(K)

SHINGLE, RADIUS = 3, 2
#: Reference fingerprints a table, the seed that makes them, and the most fingerprints of a cell that one task compares.
PIVOTS, SEED, CELL = 16, 9, 2048
#: Each level fixes 1 / (radius + 1) of the free bits; after the last one a cell is small by its few free bits.
LEVELS = 6


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp): the 64-bit SimHash of the text's word shingles; 0 for null or no words."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(K.fingerprints(shingle), "doc_id long, fp long")


def link_fingerprints(nodes: DataFrame, radius: int = RADIUS, n_pivots: int = PIVOTS, cell: int = CELL, seed: int = SEED) -> DataFrame:
    """nodes(fp, node) with distinct fp -> links (a, b) whose components are those of all pairs within the radius.

    Two fingerprints that differ in at most radius bits agree on one of radius + 1 parts of the bits, so their
    distances to all pivots within that part are equal: those distance rows are the cells. Cells of more than `cell`
    members are dealt again by the bits still free, as often as needed. Inside a cell, pairs whose distances to a
    pivot differ by more than the radius are discarded and the rest verified; a cell returns stars, not pairs.
    """
    rows = nodes.select("fp", "node", F.lit(0).cast("long").alias("cell"), F.lit(-1).cast("long").alias("free"))
    links, deal = None, K.cells(radius, n_pivots, seed)
    for level in range(LEVELS):
        rows = materialize(rows.mapInArrow(deal, "fp long, node long, cell long, free long"), "cells")
        crowded = materialize(rows.groupBy("cell").count().where(F.col("count") > cell).select("cell"), "crowded")
        last = level == LEVELS - 1 or crowded.isEmpty()
        fit = rows if last else rows.join(crowded, "cell", "left_anti")
        dealt = fit.select("cell", "fp", "node").repartition("cell").sortWithinPartitions("cell", "node")
        found = materialize(dealt.mapInPandas(K.link_sorted(radius, n_pivots, seed), "a long, b long"), "found")
        links = found if links is None else links.unionByName(found)
        if last:
            break
        rows = rows.join(crowded, "cell", "left_semi").select("fp", "node", "cell", "free")
    return links.distinct()


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp, component_id) a row: component_id is the smallest id that links within the radius reach.

    Equal fingerprints are one node, so copies cost one row each, whatever their number. Null and empty texts have
    fingerprint 0 and link like any other. Rows of a null id get a fingerprint, link nothing and get a null component;
    repeated rows repeat their result. An empty table gives no rows.
    """
    fps = materialize(fingerprints(docs, shingle, id_col, text_col), "fps")
    nodes = fps.groupBy("fp").agg(F.min("doc_id").alias("node")).where(F.col("node").isNotNull())
    roots = components(link_fingerprints(nodes, radius))
    labelled = nodes.join(roots, F.col("node") == F.col("id"), "left").select("fp", F.coalesce("root", "node").alias("component_id"))
    return fps.join(labelled, "fp", "left").select("doc_id", "fp", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"))


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: Corpus stage: words of a shingle, least similarity, blocking keys a text, and pivots.
WORDS, SIMILARITY, BANDS, STAGE_PIVOTS = 5, 0.8, 12, 64
SALT = 32
#: Texts of a block; two blocks meet in one cell.
STAGE_CELL = 256
#: Texts from which a key's rows are salted, and ids that are broadcast to pick rows without a shuffle of all of them.
CROWDED, SENT_IDS = 1024, 2_000_000


def similar_texts(docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY, bands: int = BANDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, component_id) of the documents that are not alone: groups of texts of at least that similarity.

    SimHash comes first: fingerprints of the shingle sets are linked within the radius through pivot tables
    (link_fingerprints), and the links whose texts are that similar by their shingle sets make groups. At a similarity
    of 0.8, fingerprints may differ in too many bits to be found by parts that agree, so the texts of different groups are
    also candidates if they share two sampled shingles in one of the bands. A key's texts are first compared with its
    smallest and its largest id: pairs that their pivot tables prove to be below the similarity are discarded before
    the shingle sets of the others are compared. Where that leaves a key's texts in several groups, all pairs across the groups are compared
    (across_groups). Texts of equal words are one node.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).where(F.col("doc_id").isNotNull())
    sketched = materialize(rows.mapInArrow(K.sketches(words, bands, STAGE_PIVOTS, SEED), "doc_id long, c1 long, c2 long, size long, counts binary, keys array<long>, fp long"), "sketches")
    nodes = materialize(sketched.groupBy("c1", "c2").agg(F.min("doc_id").alias("node"), *[F.any_value(c).alias(c) for c in ("size", "counts", "keys", "fp")]), "nodes")
    by_fp = materialize(similar_pairs(rows, fingerprint_pairs(nodes), words, similarity), "simhash-links")
    grouped = materialize(components(by_fp), "simhash-groups").select(F.col("id").alias("node"), F.col("root").alias("grp"))
    named = materialize(nodes.join(grouped, "node", "left").select("node", F.coalesce("grp", "node").alias("grp"), "size", "counts", "keys"), "named")
    keyed = named.select("node", "grp", F.posexplode("keys").alias("band", "key"))
    groups = keyed.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("lo"), F.max("node").alias("hi"), (F.min("grp") != F.max("grp")).alias("mixed"))
    groups = materialize(groups.where("n > 1"), "groups")
    mixed = groups.where("mixed")  # the texts of all other keys are linked already
    pairs = materialize(end_pairs(keyed.drop("grp"), groups, mixed), "ends")
    asked = among(named, pairs.select(F.explode(F.array("a", "b")).alias("node")), "node")
    end = lambda i: asked.select(F.col("node").alias(i), F.col("grp").alias(f"g{i}"), F.col("size").alias(f"n{i}"), F.col("counts").alias(f"c{i}"))
    pairs = pairs.join(end("a"), "a").join(end("b"), "b").where("ga != gb").select("a", "b", "na", "nb", "ca", "cb")
    links = by_fp.unionByName(materialize(similar_pairs(rows, pairs, words, similarity), "similar"))
    roots = materialize(components(links), "near-roots")
    links = roots.select(F.col("id").alias("a"), F.col("root").alias("b")).unionByName(across_groups(rows, keyed.drop("grp"), mixed, roots, words, similarity))
    copies = sketched.join(nodes.select("c1", "c2", "node"), ["c1", "c2"]).where(F.col("doc_id") != F.col("node")).select(F.col("doc_id").alias("a"), F.col("node").alias("b"))
    return components(links.unionByName(copies)).select(F.col("id").alias("doc_id"), F.col("root").alias("component_id"))


def end_pairs(keyed: DataFrame, groups: DataFrame, mixed: DataFrame) -> DataFrame:
    """keyed(node, band, key) -> distinct (a, b): each text of the keys in `mixed` with the key's smallest and largest
    id. Only keys of many texts are salted, so no other key's ends are repeated."""
    crowded = groups.where(F.col("n") > CROWDED).select("band", "key", F.lit(True).alias("crowded"))  # no more than bands / CROWDED of the texts
    salts = F.when(F.col("n") > CROWDED, F.lit(SALT)).otherwise(F.lit(1))
    ends = mixed.select("band", "key", "lo", "hi", F.explode(F.sequence(F.lit(0), salts - 1)).alias("salt"))
    salt = F.when(F.col("crowded"), F.pmod(F.xxhash64("node"), F.lit(SALT)).cast("int")).otherwise(F.lit(0))
    met = keyed.join(F.broadcast(crowded), ["band", "key"], "left").withColumn("salt", salt).drop("crowded").join(ends, ["band", "key", "salt"])
    return met.select(F.col("node").alias("a"), F.explode(F.array("lo", "hi")).alias("b")).where("a != b").distinct()


def among(rows: DataFrame, ids: DataFrame, id_col: str) -> DataFrame:
    """The rows whose id is among ids, of the same column. Up to SENT_IDS ids are broadcast, so the rows, which are wide,
    are not shuffled to pick a few of them."""
    ids = materialize(ids.where(F.col(id_col).isNotNull()).distinct(), "among")
    return rows.join(F.broadcast(ids) if ids.count() <= SENT_IDS else ids, id_col, "left_semi")


def fingerprint_pairs(nodes: DataFrame, radius: int = RADIUS) -> DataFrame:
    """nodes(node, fp, size, counts) -> candidate rows (a, b, na, nb, ca, cb) by SimHash: texts of one fingerprint with
    the smallest of them, and those of the fingerprints that link within the radius."""
    first = nodes.groupBy("fp").agg(F.min("node").alias("first"))
    same = nodes.join(first, "fp").where(F.col("node") != F.col("first")).select(F.col("node").alias("a"), F.col("first").alias("b"))
    links = same.unionByName(link_fingerprints(first.select("fp", F.col("first").alias("node")), radius))
    end = lambda i: nodes.select(F.col("node").alias(i), F.col("size").alias(f"n{i}"), F.col("counts").alias(f"c{i}"))
    return links.join(end("a"), "a").join(end("b"), "b").select("a", "b", "na", "nb", "ca", "cb")


def similar_pairs(rows: DataFrame, pairs: DataFrame, words: int, similarity: float) -> DataFrame:
    """The pairs (a, b) whose texts have that similarity: those that the pivot counts leave are compared exactly."""
    close = materialize(pairs.mapInArrow(K.discard(similarity), "a long, b long"), "close")
    asked = close.select(F.explode(F.array("a", "b")).alias("doc_id"))
    texts = materialize(among(rows, asked, "doc_id").dropDuplicates(["doc_id"]), "asked")
    one = close.join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("ta")), "a")
    two = one.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("tb")), "b")
    return two.select("a", "b", "ta", "tb").mapInArrow(K.verify(words, similarity), "a long, b long")


def across_groups(rows: DataFrame, keyed: DataFrame, groups: DataFrame, roots: DataFrame, words: int, similarity: float, cell: int = STAGE_CELL) -> DataFrame:
    """Links (a, b) between texts of one key that are not in one group yet, so that no candidate pair stays untested.

    Keys of up to three texts are done: each pair there has the smallest or the largest id. Keys of the same texts (by
    their number and two sums of hashes) are one. Of the others, the texts of the key's largest group (main) and the rest are cut into blocks by hash; each
    block of the rest meets each block of both, as a cell of one task. Main texts do not meet each other.
    """
    wide = materialize(keyed.join(groups.where(F.col("n") > 3).select("band", "key"), ["band", "key"]), "wide")
    sums = wide.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("node")).alias("m1"), F.bit_xor(F.xxhash64(F.lit(1), "node")).alias("m2"))
    one = sums.groupBy("n", "m1", "m2").agg(F.min(F.struct("band", "key")).alias("at")).select("at.*")
    met = wide.join(one, ["band", "key"]).join(roots, F.col("node") == F.col("id"), "left").select("band", "key", "node", F.coalesce("root", "node").alias("root"))
    met = materialize(met, "met")
    sized = met.groupBy("band", "key", "root").agg(F.count(F.lit(1)).alias("n"))
    cut = sized.groupBy("band", "key").agg(F.max(F.struct("n", "root")).alias("main"), F.sum("n").alias("n")).where(F.col("n") > F.col("main.n"))
    blocks = lambda n: F.ceil(n / F.lit(cell)).cast("int")
    cut = cut.select("band", "key", F.col("main.root").alias("main"), blocks(F.col("main.n")).alias("n_main"), blocks(F.col("n") - F.col("main.n")).alias("n_rest"))
    both = met.join(cut, ["band", "key"])
    is_main = F.col("root") == F.col("main")
    both = both.withColumn("block", F.pmod(F.xxhash64(F.lit(2), "node"), F.when(is_main, F.col("n_main")).otherwise(F.col("n_rest"))).cast("int"))
    pair = lambda i, j: F.struct(i.alias("i"), j.alias("j"))
    rest_blocks, main_blocks = F.sequence(F.lit(0), F.col("n_rest") - 1), F.sequence(F.lit(0), F.col("n_main") - 1)
    of_main = F.transform(rest_blocks, lambda x: pair(x, -1 - F.col("block")))
    of_rest = F.concat(F.transform(main_blocks, lambda x: pair(F.col("block"), -1 - x)), F.transform(rest_blocks, lambda x: pair(F.least("block", x), F.greatest("block", x))))
    dealt = both.withColumn("at", F.explode(F.when(is_main, of_main).otherwise(of_rest)))
    dealt = materialize(dealt.select(F.xxhash64("band", "key", "at.i", "at.j").alias("cell"), "node", "root"), "dealt")
    texts = among(rows, dealt.select(F.col("node").alias("doc_id")), "doc_id").dropDuplicates(["doc_id"]).select(F.col("doc_id").alias("node"), "text")
    celled = dealt.join(texts, "node").select("cell", "node", "root", "text").repartition("cell").sortWithinPartitions("cell", "node")
    return materialize(celled.mapInPandas(K.similar_sorted(words, similarity), "a long, b long"), "across")


def drop_near_duplicates(docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of docs without the documents of a group but its smallest id. Rows of a null id stay; repeated rows
    of one id are one document and stay or go together."""
    gone = similar_texts(docs, words, similarity).where(F.col("doc_id") != F.col("component_id")).select("doc_id").alias("gone")
    return docs.alias("kept").join(gone, F.col("kept.doc_id") == F.col("gone.doc_id"), "left_anti")
