"""Near-duplicate classes by a chosen-path set similarity join.

Equal sets of word shingles are one class from the start. Representatives of classes
are branched recursively by selected minwise tokens: a node's path chooses a
position of the minwise signature, and documents with one token there share a
child. Small nodes compare their members exhaustively. Nodes that stay large to the
depth limit are dense groups of edited copies: members are compared with the node's
medoid, and in a node whose members are not all connected by then, those outside its main
part are compared with all. Where that is too much, the node is first branched on by the
tokens in which members differ from the medoid, as a pair that is closer to each other
than to the medoid shares some of those. Independent trees repeat the branching to
reach the target recall, and every link is confirmed on the full sets before components
are formed.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minorlens.llm.common import fresh, giving_back, stage, unstage

#: Words of a shingle, tokens of a signature, trees, depth, members of a small node.
SHINGLE, TOKENS, TREES, DEPTH, SMALL = 5, 64, 14, 5, 10
#: Words of 64 bits of a parity sketch, rounds in which too large nodes are branched on by differences, members of a star to one copy of its medoid's row.
SKETCH, ROUNDS, STAR = 32, 2, 1024
#: Comparisons outright: of a node at most before it is branched on, and of a task about.
OUTRIGHT, TASK = 1 << 27, 1 << 23
#: Bytes of a text that are hashed at once.
PIECE = 1 << 18

_MIX = np.random.Generator(np.random.Philox(7)).integers(1, 2**63, (2, TOKENS), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_STEP = np.random.Generator(np.random.Philox(8)).integers(1, 2**63, SHINGLE, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _spread(x: np.ndarray) -> np.ndarray:
    """64-bit numbers that look random, one for each number."""
    x = x * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0xD1B54A32D192ED03)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE = np.arange(256)
_SPACE = np.isin(_BYTE, [32, *range(9, 14)])
_SAME_CASE = np.where((_BYTE >= 65) & (_BYTE <= 90), _BYTE + 32, _BYTE)
_BYTE_CODE = np.where(_SPACE, np.uint64(0), _spread(_SAME_CASE.astype(np.uint64) + np.uint64(1 << 40)))
_PLACE = _spread(np.arange(1 << 12, dtype=np.uint64)) | np.uint64(1)


def _words_of(data: np.ndarray) -> np.ndarray:
    """Hashes of the words of some bytes: sums of a byte's code times its place's, mixed."""
    global _PLACE
    space = _SPACE[data]
    starts = np.flatnonzero(~space & np.concatenate([[True], space[:-1]]))
    if not len(starts):
        return np.zeros(0, np.uint64)
    data = data[starts[0]:]
    starts = starts - starts[0]
    lengths = np.diff(np.append(starts, len(data)))
    if (longest := int(lengths.max())) > len(_PLACE):
        _PLACE = _spread(np.arange(longest, dtype=np.uint64)) | np.uint64(1)
    place = np.arange(len(data)) - np.repeat(starts, lengths)
    return _spread(np.add.reduceat(_BYTE_CODE[data] * _PLACE[place], starts))


def word_hashes(text: str | None) -> np.ndarray:
    """Hashes of a whole text's words, cut at ASCII white space and lower-cased in A-Z, in sequence."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8) if text else np.zeros(0, np.uint8)
    if len(data) <= PIECE:
        return _words_of(data)
    out, at = [], 0
    while at < len(data):
        end = min(at + PIECE, len(data))
        while end < len(data) and not (gap := _SPACE[data[end:end + PIECE]]).any():
            end = min(end + PIECE, len(data))  # one word longer than a piece
        if end < len(data):
            end += int(np.argmax(gap))
        out.append(_words_of(data[at:end]))
        at = end
    return np.concatenate(out)


def shingles(text: str | None) -> np.ndarray:
    """Sorted hashes of the distinct shingles of a whole text; a text of fewer words is one shingle."""
    h = word_hashes(text)
    if not len(h):
        return h
    n = min(SHINGLE, len(h))
    out = np.zeros(len(h) - n + 1, np.uint64)
    for k in range(n):
        out += h[k:len(out) + k] * _STEP[k]
    out ^= out >> np.uint64(31)
    out *= np.uint64(0x9E3779B97F4A7C15)
    out ^= out >> np.uint64(29)
    return np.unique(out)


def signature(shingles: np.ndarray) -> np.ndarray:
    """The least hash under each of TOKENS hash functions, 32 bits of it."""
    out = np.full(TOKENS, np.iinfo(np.uint64).max, np.uint64)
    for a in range(0, len(shingles), 4096):
        part = shingles[a:a + 4096, None]
        out = np.minimum(out, (part * _MIX[0] + _MIX[1]).min(axis=0))
    return (out >> np.uint64(32)).astype(np.uint32).view(np.int32)


def parity_sketch(shingles: np.ndarray) -> np.ndarray:
    """Parities of the numbers of shingles in 64 * SKETCH buckets: two sketches differ in as many bits as two sets in shingles, or fewer."""
    odd = np.bincount((shingles >> np.uint64(20)) % np.uint64(64 * SKETCH), minlength=64 * SKETCH) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def document_sets(docs: DataFrame) -> DataFrame:
    """docs' rows as (rk, rk2, id, n_shingles, digest, sig, odd); the last three are null for an empty set."""

    def of(text: str | None) -> tuple:
        s = shingles(text)
        return (len(s), xxhash.xxh3_128_digest(s.tobytes()), signature(s), parity_sketch(s)) if len(s) else (0, None, None, None)

    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found = [of(t) for t in batch.pop("text")]
            yield batch.assign(**{name: [f[k] for f in found] for k, name in enumerate(("n_shingles", "digest", "sig", "odd"))})

    kind = docs.schema["id"].dataType.simpleString()
    return docs.mapInPandas(giving_back(build), f"rk long, rk2 long, id {kind}, n_shingles long, digest binary, sig array<int>, odd array<long>")


def _position(b: Column, level: int) -> Column:
    """The signature position that a branch chooses at a level: another at each level."""
    return F.pmod(F.xxhash64(b) + level * 19, F.lit(TOKENS)).cast("int")


def _branches(rows: DataFrame, level: int, threshold: float) -> DataFrame:
    """Children of large nodes: rows (path, b, cid, sig) to the same with longer paths.

    Some nodes branch twice, so that one path is expected to survive at the threshold.
    """
    two = F.pmod(F.xxhash64("path", F.lit("second")), F.lit(1000)) < int(1000 * (1 / threshold - 1))
    b = F.explode(F.when(two, F.array("b", F.xxhash64("b", "path"))).otherwise(F.array("b"))).alias("b")
    out = rows.select("path", "cid", "sig", b)
    return out.select(F.xxhash64("path", "b", F.get("sig", _position(F.col("b"), level))).alias("path"), "b", "cid", "sig")


def _counted(rows: DataFrame) -> DataFrame:
    """rows with the size of their node, without those alone in it."""
    sizes = rows.groupBy("path").agg(F.count("*").alias("size")).where("size > 1")
    return rows.join(sizes, "path")


def leaf_nodes(classes: DataFrame, threshold: float, trees: int = TREES, depth: int = DEPTH) -> tuple[DataFrame, DataFrame]:
    """From (cid, sig): ((path, cid, size): members of the nodes in which a search ends, of all trees; (cid, score)).

    A score adds up the logarithms of the sizes of a class's first nodes. In a group of
    edited copies the original, or its closest copy, has the commonest token at most positions.
    """
    rng = np.random.Generator(np.random.Philox(9))
    first = rng.permutation(TOKENS)[: min(TOKENS, math.ceil(trees / threshold))]
    start = F.explode(F.array(*[F.struct(F.lit(int(k)).alias("k"), F.get("sig", F.lit(int(k))).alias("token")) for k in first])).alias("t")
    rows = classes.select("cid", start).select(F.xxhash64("t.k", "t.token").alias("path"), F.col("t.k").cast("long").alias("b"), "cid")
    n = classes.count()
    level1 = stage(_counted(rows), "nodes", n * len(first))
    scores = level1.groupBy("cid").agg(F.sum(F.round(F.log2("size") * 1000).cast("long")).alias("score"))
    found = [level1.where(F.col("size") <= SMALL).select("path", "cid", "size")]
    large = level1.where(F.col("size") > SMALL).join(classes.select("cid", "sig"), "cid")
    for level in range(2, depth + 1):
        nodes = stage(_counted(_branches(large, level, threshold)), "nodes", n)
        if nodes.isEmpty():
            break
        found.append((nodes if level == depth else nodes.where(F.col("size") <= SMALL)).select("path", "cid", "size"))
        large = nodes.where(F.col("size") > SMALL).drop("size")
    out = found[0]
    for f in found[1:]:
        out = out.union(f)
    return out, scores


def _alike(x: str, y: str, per_cent: int) -> Column:
    """What no linked pair fails, of rows x and y (prefixes of n, odd, sig): exact on sizes and sketches; on signatures but for a chance of about 1e-6."""
    share = per_cent / 100
    least = int(TOKENS * share - 5 * math.sqrt(TOKENS * share * (1 - share)))
    total = F.col(f"{x}n") + F.col(f"{y}n")
    differ = F.aggregate(F.zip_with(f"{x}odd", f"{y}odd", lambda a, b: F.bit_count(a.bitwiseXOR(b))), F.lit(0), lambda a, b: a + b)
    agree = F.size(F.filter(F.zip_with(f"{x}sig", f"{y}sig", lambda a, b: a == b), lambda same: same))
    sizes = 100 * F.least(f"{x}n", f"{y}n") >= per_cent * F.greatest(f"{x}n", f"{y}n")
    return sizes & (differ * (100 + per_cent) <= total * (100 - per_cent)) & (agree >= least)


def _pairs_in_small(leaves: DataFrame, members: DataFrame, per_cent: int) -> DataFrame:
    """All pairs of each node of at most SMALL members."""
    group = leaves.join(members, "cid").groupBy("path").agg(F.sort_array(F.collect_list(F.struct("cid", "n", "sig", "odd"))).alias("m"))
    rows = group.select("m", F.posexplode("m").alias("i", "x")).select("x", F.explode(F.slice("m", F.col("i") + 2, F.size("m"))).alias("y"))
    return rows.where(_alike("x.", "y.", per_cent)).select(F.col("x.cid").alias("a"), F.col("y.cid").alias("b"))


def _stars(nodes: DataFrame, scores: DataFrame, least: int = 1) -> DataFrame:
    """(m, score, cid, part, parts): each member of a node (path, cid) with the node's medoid and its score, nodes of one medoid as one.

    Pairs meet in `least` nodes or more. parts is how many copies of the medoid's row its members share, by STAR members each.
    """
    medoid = nodes.join(scores, "cid").groupBy("path").agg(F.max(F.struct("score", "cid")).alias("best"))
    medoid = medoid.select("path", F.col("best.cid").alias("m"), "best.score")
    out = nodes.join(medoid, "path").where("m <> cid").groupBy("m", "score", "cid").agg(F.count("*").alias("k")).where(F.col("k") >= least).drop("k")
    sizes = out.groupBy("m").agg(F.ceil(F.count("*") / STAR).cast("int").alias("parts"))
    return out.join(sizes, "m").withColumn("part", F.pmod(F.xxhash64("cid"), F.col("parts")).cast("int"))


def star_roots(linked: DataFrame) -> DataFrame:
    """(cid, root) from links of members with medoids (m, score, cid): the linked medoid of the highest score, or that one's, twice over.

    Rows of one root are connected, rows of different roots may be. A medoid's score is
    its members' highest, so the way up has no end but at a root.
    """
    best = linked.groupBy("cid").agg(F.max(F.struct("score", "m"))["m"].alias("root"))
    up = best.join(linked.select(F.col("m").alias("cid")).distinct(), "cid", "left_semi").select(F.col("cid").alias("root"), F.col("root").alias("up"))
    out = best
    for _ in range(2):
        out = out.join(up, "root", "left").select("cid", F.coalesce("up", "root").alias("root"))
    return out


def _with_medoid(stars: DataFrame, rows: DataFrame) -> DataFrame:
    """stars with the struct m_: the medoid's row of rows (cid, ...), dealt to as many tasks as a star has parts."""
    held = [F.col(c) for c in rows.columns if c != "cid"]
    copies = stars.select("m", "parts").distinct().join(rows.select(F.col("cid").alias("m"), F.struct(*held).alias("m_")), "m")
    copies = copies.select("m", "m_", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    return stars.join(copies, ["m", "part"])


def _dense_links(dense: DataFrame, scores: DataFrame, members: DataFrame, sets: DataFrame, links: DataFrame, per_cent: int, n: int) -> DataFrame:
    """links, and those in dense nodes (path, cid) that their components need.

    Members are linked with their medoids. Stars that are still in several parts are compared
    outright, what lies outside the main part with all; if that is over OUTRIGHT comparisons
    they are branched on by position and token where members differ from the medoid,
    and their children are the next round's nodes. n: how many members there are about.
    """
    nodes, linked = dense, None
    for k in range(ROUNDS + 1):
        if nodes.isEmpty():
            break
        stars = stage(_stars(nodes, scores), "stars", n)
        new = stage(_linked_to_medoid(stars, members, sets, per_cent), "linked", n)
        linked = new if linked is None else linked.union(new)
        roots = stage(star_roots(linked), "roots", n)
        whole = stars.select("m", "cid").union(stars.select("m", "m").distinct())
        # stars of one root are one group, so that its members are met once, however many trees found them
        whole = whole.join(roots.toDF("m", "up"), "m", "left").select(F.coalesce("up", "m").alias("m"), "cid").distinct()
        named = whole.join(roots, "cid", "left").withColumn("root", F.coalesce("root", "cid"))
        named = stage(in_parts(named, "m"), "apart", n)
        fits = F.lit(k == ROUNDS) | (F.col("size") * F.col("outside") <= OUTRIGHT)
        pairs = _apart(named.where(fits), members, per_cent)
        links = links.union(new.select("m", "cid")).union(stage(confirmed(pairs, sets, per_cent), "links", n))
        large = named.where(~fits)
        if large.isEmpty():
            break
        differ = F.expr("filter(transform(sig, (t, i) -> CASE WHEN t <> m_.sig[i] THEN struct(i, t) END), d -> d IS NOT NULL)")
        rows = _with_medoid(large.withColumn("parts", F.ceil(F.col("size") / STAR).cast("int")).withColumn("part", F.pmod(F.xxhash64("cid"), F.col("parts")).cast("int")), members.select("cid", "sig"))
        rows = rows.join(members.select("cid", "sig"), "cid").select("m", "cid", "root", F.explode(differ).alias("d"))
        children = in_parts(rows.select(F.xxhash64("m", "d").alias("path"), "cid", "root"), "path")
        nodes = stage(children.select("path", "cid"), "children")
    return links


def in_parts(rows: DataFrame, node: str) -> DataFrame:
    """rows (node, cid, root) of the nodes whose members have several roots, with the node's size, main root and members outside that."""
    parts = rows.groupBy(node, "root").agg(F.count("*").alias("k")).groupBy(node).agg(F.sum("k").alias("size"), F.max(F.struct("k", "root")).alias("most"))
    parts = parts.select(node, "size", F.col("most.root").alias("main"), (F.col("size") - F.col("most.k")).alias("outside")).where("outside > 0")
    return rows.join(parts, node)


def _linked_to_medoid(stars: DataFrame, members: DataFrame, sets: DataFrame, per_cent: int) -> DataFrame:
    """Members and medoids (m, score, cid) that link: sizes, sketches and signatures first, then the full sets."""
    rows = _with_medoid(stars, members).join(members, "cid")
    rows = rows.where(_alike("m_.", "", per_cent)).select("m", "score", "cid", "part", "parts")
    rows = _with_medoid(rows, sets).join(sets, "cid").where(_linked(F.col("m_.shingles"), F.col("shingles"), per_cent))
    return rows.select("m", "score", "cid")


def _apart(nodes: DataFrame, members: DataFrame, per_cent: int) -> DataFrame:
    """Pairs of different roots that may link, of nodes as in_parts gives them: what is outside the main part with all.

    The comparisons of a large node are dealt to several tasks; keys, sizes, sketches and
    signatures alone are moved, and pairs that cannot link are never made.
    """
    parts = F.ceil(F.col("size") * F.col("outside") / TASK).cast("int")
    held = nodes.withColumn("parts", parts).join(members, "cid")
    rest = held.where("root <> main").select("m", F.pmod(F.xxhash64("cid"), F.col("parts")).cast("int").alias("part"), *[F.col(c).alias(f"x_{c}") for c in ("cid", "root", "n", "odd", "sig")])
    held = held.select("m", "cid", "root", "n", "odd", "sig", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    on = (held["m"] == rest["m"]) & (held["part"] == rest["part"]) & (F.col("root") != F.col("x_root")) & _alike("", "x_", per_cent)
    return rest.join(held, on).select(F.least("cid", "x_cid").alias("a"), F.greatest("cid", "x_cid").alias("b")).distinct()


def _linked(x: Column, y: Column, per_cent: int) -> Column:
    both = F.size(F.array_intersect(x, y))
    return 100 * both >= per_cent * (F.size(x) + F.size(y) - both)


def confirmed(pairs: DataFrame, sets: DataFrame, per_cent: int) -> DataFrame:
    """Pairs whose full sets reach the similarity."""
    one = sets.select(F.col("cid").alias("a"), F.col("shingles").alias("x"))
    two = sets.select(F.col("cid").alias("b"), F.col("shingles").alias("y"))
    return pairs.join(one, "a").join(two, "b").where(_linked(F.col("x"), F.col("y"), per_cent)).select("a", "b")


def full_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(cid, shingles) of the classes in wanted (cid, rk, rk2), from the documents' whole texts."""

    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for at in range(0, len(batch), 256):
                part = batch.iloc[at:at + 256]
                yield pd.DataFrame({"cid": part["cid"], "shingles": [shingles(t).view(np.int64) for t in part["text"]]})

    rows = docs.select("rk", "rk2", "text").join(wanted, ["rk", "rk2"]).select("cid", "text")
    return rows.mapInPandas(giving_back(build), "cid long, shingles array<long>").dropDuplicates(["cid"])


def components(links: DataFrame, rows: int | None = None, limit: int = 60) -> DataFrame:
    """(node, root) of every linked node: the least node reachable, by alternating stars.

    Each round points neighbours at the least one they see; it ends when every node
    points at a root. Only two numbers a round come to the driver. rows: of links, about.
    """
    edges = stage(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges", rows)
    rows = edges.count()
    for _ in range(limit):
        if not rows:
            break
        both = edges.select("u", "v").union(edges.select("v", "u"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.union(least.where("m < u").select("u", F.col("m").alias("v"))).distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").where("v <> m").select(F.greatest("v", "m").alias("u"), F.least("v", "m").alias("v"))
        # of the same nodes a round makes few more rows than it found, and fewer in the end
        new = stage(small.union(down.select("u", F.col("m").alias("v"))).distinct(), "edges", rows)
        unstage(edges)
        edges = new
        rows, nodes = edges.agg(F.count("*"), F.count_distinct("u")).first()
        if rows == nodes and edges.join(edges.select(F.col("u").alias("v")), "v", "left_semi").isEmpty():
            break
    roots = edges.groupBy("u").agg(F.min("v").alias("root")).select(F.col("u").alias("node"), "root")
    return roots.union(roots.select("root", "root").distinct())


def near_duplicates(docs: DataFrame, per_cent: int = 80, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: rk, rk2, id_col, n_shingles, component_id, kept.

    Rows are linked where 100 * intersection >= per_cent * union of their shingle
    sets. component_id is the least non-null id of the component; kept says that the
    row has it (rows of a component without any id: all kept). Null, empty and
    wordless texts have the empty set and are linked with nothing; a text of fewer
    words than a shingle is one shingle. Repeated rows are one class; an empty table
    gives no rows; long texts are hashed piece by piece. rk and rk2, 128 bits of hash,
    identify (id, text); other columns are not read.
    """
    threshold = per_cent / 100
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    rows = rows.select(*row_keys(F.col("id"), F.col("text")), "id", "text")
    each = stage(document_sets(rows), "sets")
    one = F.min_by(F.struct("rk", "rk2", "n_shingles", "sig", "odd"), F.struct("id", "rk", "rk2")).alias("r")
    grouped = each.where("digest is not null").groupBy("digest").agg(one)
    classes = stage(grouped.select("digest", "r.rk", "r.rk2", F.col("r.n_shingles").alias("n"), "r.sig", "r.odd", F.monotonically_increasing_id().alias("cid")), "classes")
    n = classes.count()
    members = classes.select("cid", "n", "sig", "odd")
    leaves, scores = leaf_nodes(classes.select("cid", "sig"), threshold)
    dense = stage(leaves.where(F.col("size") > SMALL).select("path", "cid"), "leaves", n)
    pairs = stage(_pairs_in_small(leaves.where(F.col("size") <= SMALL), members, per_cent).distinct(), "pairs", n)
    some = pairs.select(F.col("a").alias("cid")).union(pairs.select("b")).union(dense.select("cid")).distinct()
    sets = stage(full_sets(rows, classes.select("rk", "rk2", "cid").join(some, "cid", "left_semi")), "full", 4 * n)
    links = stage(confirmed(pairs, sets, per_cent), "links", n)
    roots = components(_dense_links(dense, scores, members, sets, links, per_cent, n), n)
    named = classes.join(roots, classes["cid"] == roots["node"], "left").select("digest", F.coalesce("root", "cid").alias("root"))
    rows = each.select("rk", "rk2", "id", "n_shingles", "digest").join(named, "digest", "left")
    ids = rows.where("root is not null").groupBy("root").agg(F.min("id").alias("least"))
    out = rows.join(ids, "root", "left").withColumn("component_id", F.when(F.col("root").isNull(), F.col("id")).otherwise(F.col("least")))
    return out.select("rk", "rk2", F.col("id").alias(id_col), "n_shingles", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.col("component_id").isNull()).alias("kept"))


def row_keys(row_id: Column, text: Column) -> list[Column]:
    """rk and rk2: hashes of id and text; nulls and empty texts differ."""
    return [F.xxhash64(F.lit(k), row_id, F.lit(k), text).alias(name) for k, name in ((0, "rk"), (1, "rk2"))]


def one_of_each(docs: DataFrame, per_cent: int = 80, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """docs without all but one document of each component; repeated rows are one document."""
    rk, rk2 = fresh(docs, "row_key", "row_key2")
    found = near_duplicates(docs.select(id_col, text_col), per_cent, text_col, id_col).where("kept")
    keep = stage(found.groupBy("rk", "rk2").agg(F.count("*").alias("copies")), "kept")
    repeated = not keep.where("copies > 1").isEmpty()
    keys = [k.alias(name) for k, name in zip(row_keys(F.col(id_col), F.col(text_col).cast("string")), (rk, rk2))]
    out = docs.select("*", *keys).join(keep.select(F.col("rk").alias(rk), F.col("rk2").alias(rk2)), [rk, rk2], "left_semi")
    return (out.dropDuplicates([rk, rk2]) if repeated else out).drop(rk, rk2)
