"""Cropped and edited copies of images by local descriptors.

Corners at several scales get a direction from their intensity centroid and a string
of binary tests turned to that direction. Parts of the strings, two by two, key Hamming
tables: two strings that differ in few bits agree on two parts in sequence. Images that meet under enough keys
are compared descriptor by descriptor, and a link needs matches that agree on one
similarity transform. A crowded key links its images with one of them first; where that
leaves several parts, the key is refined by the next part of the string, which connects more;
at the last all pairs that share enough keys and are still apart are compared.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.llm.common import stage
from minorlens.llm.neardup import _stars, _with_medoid, components, in_parts, star_roots

#: Scales and corners kept of each at most in a tile; sides of a tile, bits, parts of a string; radii of the patch and its centroid.
SCALES, CORNERS, TILE, BITS, PARTS, REACH, CENTROID = (1.0, 0.7071, 0.5), (16, 12, 8), 64, 128, 4, 8, 7
#: Members up to which a key pairs all, shared keys of a candidate, bits two matched strings may differ in, pixels a match may be off, agreeing matches of a link, descriptors compared at once.
SMALL, VOTES, FAR, OFF, AGREE, BLOCK = 6, 2, 24, 3.0, 6, 256

_rng = np.random.Generator(np.random.Philox(11))
_TESTS = np.clip(_rng.normal(0, REACH / 2.2, (BITS, 2, 2)), -REACH, REACH)
_yx = np.mgrid[-CENTROID:CENTROID + 1, -CENTROID:CENTROID + 1].reshape(2, -1)
_DISC = _yx[:, (_yx**2).sum(axis=0) <= CENTROID**2]
_EDGE = int(np.ceil(REACH * 1.42)) + 1


def decode(data: bytes | None) -> np.ndarray | None:
    """Grey values of a binary PGM or an 8-bit PNG that is not interlaced; None for anything else."""
    try:
        if data and data[:2] == b"P5":
            head, at = [], 2
            while len(head) < 3:
                while data[at:at + 1].isspace():
                    at += 1
                if data[at:at + 1] == b"#":
                    at = data.index(b"\n", at)
                    continue
                end = at
                while not data[end:end + 1].isspace():
                    end += 1
                head.append(int(data[at:end]))
                at = end
            w, h, most = head
            return np.frombuffer(data, np.uint8, w * h, at + 1).reshape(h, w).astype(np.float32) * (255 / most) if most < 256 else None
        if data and data[:8] == b"\x89PNG\r\n\x1a\n":
            return _png(data)
    except (ValueError, IndexError, struct.error, zlib.error, KeyError):
        return None
    return None


def _png(data: bytes) -> np.ndarray | None:
    at, body, shape = 8, b"", (0, 0, 0, 0, 0)
    while at < len(data):
        size, kind = struct.unpack(">I4s", data[at:at + 8])
        if kind == b"IHDR":
            w, h, depth, colour, _, _, lace = struct.unpack(">IIBBBBB", data[at + 8:at + 21])
            shape = (w, h, depth, colour, lace)
        elif kind == b"IDAT":
            body += data[at + 8:at + 8 + size]
        at += size + 12
    w, h, depth, colour, lace = shape
    if depth != 8 or lace:
        return None
    n = {0: 1, 2: 3, 4: 2, 6: 4}[colour]
    rows = np.frombuffer(zlib.decompress(body), np.uint8).reshape(h, w * n + 1)
    out = np.zeros((h, w * n), np.uint8)
    above = np.zeros(w * n, np.int32)
    for y in range(h):
        kind, line = rows[y, 0], rows[y, 1:].astype(np.int32)
        if kind == 2:
            line = (line + above) & 255
        elif kind:
            for x in range(w * n):
                left, up, corner = (line[x - n] if x >= n else 0), above[x], (above[x - n] if x >= n else 0)
                guess = left if kind == 1 else (left + up) // 2
                if kind == 4:
                    near = [abs(up - corner), abs(left - corner), abs(left + up - 2 * corner)]
                    guess = (left, up, corner)[int(np.argmin(near))]
                line[x] = (line[x] + guess) & 255
        out[y], above = line, line
    grey = out.reshape(h, w, n).astype(np.float32)
    return grey[..., 0] if n < 3 else grey[..., :3].mean(axis=2)


def _blur(a: np.ndarray) -> np.ndarray:
    p = np.pad(a, 1, mode="edge")
    p = p[:-2] + 2 * p[1:-1] + p[2:]
    return (p[:, :-2] + 2 * p[:, 1:-1] + p[:, 2:]) / 16


def _resized(a: np.ndarray, scale: float) -> np.ndarray:
    h, w = int(a.shape[0] * scale), int(a.shape[1] * scale)
    y, x = np.minimum(np.arange(h) / scale, a.shape[0] - 1.001), np.minimum(np.arange(w) / scale, a.shape[1] - 1.001)
    y0, x0 = y.astype(int), x.astype(int)
    fy, fx = (y - y0)[:, None], (x - x0)[None]
    top = a[y0][:, x0] * (1 - fx) + a[y0][:, x0 + 1] * fx
    return top * (1 - fy) + (a[y0 + 1][:, x0] * (1 - fx) + a[y0 + 1][:, x0 + 1] * fx) * fy


def strongest(y: np.ndarray, x: np.ndarray, strength: np.ndarray, side: float, keep: int) -> np.ndarray:
    """Which corners are among the `keep` strongest of their tile, so that their number grows with the area."""
    tile = (y // side).astype(np.int64) * (1 << 32) + (x // side).astype(np.int64)
    order = np.lexsort((np.arange(len(y)), -strength, tile))
    new = np.concatenate([[True], np.diff(tile[order]) != 0]) if len(order) else np.zeros(0, bool)
    at = np.arange(len(order))
    return order[at - np.maximum.accumulate(np.where(new, at, 0)) < keep]


def describe(grey: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """(corners x (y, x, scale, angle) in the image's own pixels, corners x BITS/8 bytes)."""
    places, strings = [], []
    for scale, keep in zip(SCALES, CORNERS):
        if grey is None or min(grey.shape) * scale < 2 * _EDGE + 3:
            continue
        a = _blur(grey if scale == 1.0 else _resized(_blur(grey), scale))
        gy, gx = np.gradient(a)
        xx, yy, xy = _blur(gx * gx), _blur(gy * gy), _blur(gx * gy)
        strength = xx * yy - xy * xy - 0.05 * (xx + yy) ** 2
        inner = strength[_EDGE:-_EDGE, _EDGE:-_EDGE]
        around = np.max([strength[_EDGE + i:strength.shape[0] - _EDGE + i, _EDGE + j:strength.shape[1] - _EDGE + j] for i in (-1, 0, 1) for j in (-1, 0, 1)], axis=0)
        y, x = np.nonzero((inner == around) & (inner > 1e-3))
        best = strongest(y, x, inner[y, x], TILE * scale, keep)
        if not len(best):
            continue
        y, x = y[best] + _EDGE, x[best] + _EDGE
        disc = a[y[:, None] + _DISC[0], x[:, None] + _DISC[1]]
        angle = np.arctan2(disc @ _DISC[0], disc @ _DISC[1])
        cos, sin = np.cos(angle)[:, None, None], np.sin(angle)[:, None, None]
        ty = np.rint(sin * _TESTS[None, :, :, 1] + cos * _TESTS[None, :, :, 0]).astype(int) + y[:, None, None]
        tx = np.rint(cos * _TESTS[None, :, :, 1] - sin * _TESTS[None, :, :, 0]).astype(int) + x[:, None, None]
        seen = a[ty, tx]
        strings.append(np.packbits(seen[:, :, 0] < seen[:, :, 1], axis=1))
        places.append(np.stack([y / scale, x / scale, np.full(len(y), 1 / scale), angle], axis=1))
    if not places:
        return np.zeros((0, 4), np.float32), np.zeros((0, BITS // 8), np.uint8)
    return np.concatenate(places).astype(np.float32), np.concatenate(strings)


def _nearest(strings1: np.ndarray, strings2: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each string of the first, the nearest of the second (the first of equals) and how many bits it differs in."""
    one, two = strings1.view(np.uint64), strings2.view(np.uint64)
    found = []
    for at in range(0, len(one), BLOCK):
        far = np.bitwise_count(one[at:at + BLOCK, None] ^ two[None]).sum(axis=2, dtype=np.int32)
        j = far.argmin(axis=1)
        found.append((j, far[np.arange(len(j)), j]))
    return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])


def agreeing(places1: np.ndarray, strings1: np.ndarray, places2: np.ndarray, strings2: np.ndarray) -> int:
    """Most mutual matches that one similarity transform explains."""
    if not len(places1) or not len(places2):
        return 0
    j, far = _nearest(strings1, strings2)
    back, _ = _nearest(strings2, strings1)
    i = np.arange(len(places1))
    good = (far <= FAR) & (back[j] == i)
    a, b = places1[i[good]], places2[j[good]]
    if len(a) < AGREE:
        return len(a)
    turn, grow = b[:, 3] - a[:, 3], b[:, 2] / a[:, 2]
    most = 0
    for at in range(0, len(a), BLOCK):  # each match proposes a transform
        p = slice(at, at + BLOCK)
        y, x = a[None, :, 0] - a[p, None, 0], a[None, :, 1] - a[p, None, 1]
        cos, sin = np.cos(turn[p])[:, None], np.sin(turn[p])[:, None]
        y2 = grow[p, None] * (cos * y + sin * x) + b[p, None, 0]
        x2 = grow[p, None] * (cos * x - sin * y) + b[p, None, 1]
        off = np.hypot(y2 - b[None, :, 0], x2 - b[None, :, 1])
        most = max(most, int((off <= OFF * np.maximum(1, b[None, :, 2])).sum(axis=1).max()))
    return most


def described(images: DataFrame, media_col: str) -> DataFrame:
    """(cid, digest, decoded, n, places, strings, parts): one row per row, cid its number.

    digest is that of the descriptors if they suffice for a link, else that of the bytes.
    """

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            grey = [decode(m) for m in batch["media"]]
            found = [describe(g) for g in grey]
            marks = [None if m is None else xxhash.xxh3_128_digest(m) if len(p) < AGREE else xxhash.xxh3_128_digest(p.tobytes() + s.tobytes()) for m, (p, s) in zip(batch["media"], found)]
            yield pd.DataFrame({
                "cid": batch["cid"], "digest": marks, "decoded": [g is not None for g in grey],
                "n": [len(p) for p, _ in found], "places": [p.tobytes() for p, _ in found], "strings": [s.tobytes() for _, s in found],
                "parts": [np.ascontiguousarray(s).view(np.int32).ravel() for _, s in found],
            })

    rows = images.select("cid", F.col(media_col).alias("media"))
    return rows.mapInPandas(local, "cid long, digest binary, decoded boolean, n int, places binary, strings binary, parts array<int>")


def table_keys(images: DataFrame) -> DataFrame:
    """(path, cid, w2..): each two parts in sequence of each string as a key, with the parts that follow; each key of an image once."""
    at = F.col("at")
    word = lambda k: F.get("parts", at * PARTS + F.pmod(F.col("part") + k, F.lit(PARTS)))
    one = images.where("n > 0").select("cid", "parts", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("at"))
    one = one.select("cid", "parts", "at", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))).alias("part"))
    rows = one.select("cid", "part", *[word(k).alias(f"w{k}") for k in range(PARTS)])
    return rows.select(F.xxhash64("part", "w0", "w1").alias("path"), "cid", *[f"w{k}" for k in range(2, PARTS)]).dropDuplicates(["path", "cid"])


def links(images: DataFrame) -> DataFrame:
    """(a, b): links between images (cid, n, parts, places, strings), of each component as many as connect it at least.

    All pairs that share VOTES keys are compared, unless they are connected already, however
    crowded the keys are: stars and refined keys only connect what they can before that.
    """
    n = images.count()
    rows = stage(table_keys(images), "keys")
    rows = rows.join(rows.groupBy("path").agg(F.count("*").alias("size")).where("size > 1"), "path")
    scores = stage(rows.groupBy("cid").agg(F.sum(F.round(F.log2("size") * 1000).cast("long")).alias("score")), "scores", n)
    few = rows.where(F.col("size") <= SMALL).groupBy("path").agg(F.sort_array(F.collect_list("cid")).alias("m"))
    pairs = few.select("m", F.posexplode("m").alias("i", "a")).select("a", F.explode(F.slice("m", F.col("i") + 2, F.size("m"))).alias("b"))
    shared = pairs.groupBy("a", "b").agg(F.count("*").alias("votes"))
    found = stage(confirmed(shared.where(F.col("votes") >= VOTES).select("a", "b"), images), "links", n)
    crowds = stage(rows.where(F.col("size") > SMALL).drop("size"), "crowds")
    nodes, linked = crowds, None
    for level in range(2, PARTS):
        if nodes.isEmpty():
            break
        stars = stage(_stars(nodes.select("path", "cid"), scores, VOTES if level == 2 else 1), "stars", n)
        near = stage(confirmed(stars, images, True), "linked", n).withColumnsRenamed({"a": "m", "b": "cid"}).join(scores.withColumnRenamed("cid", "m"), "m")
        linked = near if linked is None else linked.union(near)
        found = found.union(near.select("m", "cid"))
        apart = nodes.join(star_roots(linked), "cid", "left").withColumn("root", F.coalesce("root", "cid"))
        apart = in_parts(apart, "path").drop("size", "main", "outside")
        apart = apart.withColumn("path", F.xxhash64("path", f"w{level}")).dropDuplicates(["path", "cid"])
        apart = stage(in_parts(apart, "path"), "apart", n)
        found = found.union(stage(confirmed(_between(apart.where(F.col("size") <= SMALL)).select("a", "b").distinct(), images), "links", n))
        nodes = apart.where(F.col("size") > SMALL).drop("size", "main", "outside", "root")
    if linked is None:
        return found
    # what is still apart in crowded keys, with the votes of small keys that did not suffice alone
    roots = stage(components(found.toDF("a", "b"), n), "roots", n).withColumnRenamed("node", "cid")
    apart = crowds.select("path", "cid").join(roots, "cid", "left").withColumn("root", F.coalesce("root", "cid"))
    crowded = _between(stage(in_parts(apart, "path"), "apart", n)).groupBy("a", "b").agg(F.count("*").alias("more"))
    pairs = crowded.join(shared, ["a", "b"], "left").withColumn("votes", F.coalesce("votes", F.lit(0)))
    pairs = pairs.where((F.col("votes") < VOTES) & (F.col("votes") + F.col("more") >= VOTES)).select("a", "b")
    return found.union(confirmed(stage(pairs, "pairs", n), images))


def _between(nodes: DataFrame) -> DataFrame:
    """(path, a, b): pairs of different roots, of nodes as in_parts gives them: what is outside the main part with all."""
    rest = nodes.where("root <> main").select("path", F.col("cid").alias("x"), F.col("root").alias("rx"))
    pairs = rest.join(nodes.select("path", "cid", "root"), "path").where("root <> rx")
    return pairs.select("path", F.least("cid", "x").alias("a"), F.greatest("cid", "x").alias("b")).distinct()


def confirmed(pairs: DataFrame, images: DataFrame, star: bool = False) -> DataFrame:
    """Pairs (a, b) with AGREE matches under one transform; stars come as (m, cid, part, parts) and go as m and cid in that sequence."""

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        place = lambda x: np.frombuffer(x, np.float32).reshape(-1, 4)
        string = lambda x: np.frombuffer(x, np.uint8).reshape(-1, BITS // 8)
        for t in batches:
            same = [agreeing(place(p), string(s), place(q), string(r)) >= AGREE for p, s, q, r in zip(t["p"], t["s"], t["q"], t["r"])]
            yield t.loc[np.array(same, bool), ["a", "b"]]

    held = images.select("cid", "places", "strings")
    if star:
        rows = _with_medoid(pairs, held).join(held, "cid").select(F.col("m").alias("a"), F.col("cid").alias("b"), F.col("m_.places").alias("p"), F.col("m_.strings").alias("s"), F.col("places").alias("q"), F.col("strings").alias("r"))
    else:
        side = lambda c, p, s: held.select(F.col("cid").alias(c), F.col("places").alias(p), F.col("strings").alias(s))
        rows = pairs.join(side("a", "p", "s"), "a").join(side("b", "q", "r"), "b")
    return rows.mapInPandas(local, "a long, b long")


def image_copies(images: DataFrame, media_col: str, id_col: str) -> DataFrame:
    """One row per row: id_col, decoded, n_corners, class_id (the least id of its class), kept.

    Images with equal descriptors, enough for a link, are one class from the start, as are
    equal bytes. Null, undecodable and featureless images have no corners and share a
    class with equal bytes alone; null media are classes of their own; large images have more corners and are
    compared in blocks. Rows of a class without any id have a null class_id and are kept.
    Repeated rows share a class; an empty table gives no rows. Other columns are not read.
    """
    numbered = stage(images.select(F.monotonically_increasing_id().alias("cid"), F.col(id_col).alias("id"), F.col(media_col).alias("media")), "images")
    all_ = stage(described(numbered, "media"), "descriptors")
    first = all_.where("digest is not null").groupBy("digest").agg(F.min("cid").alias("rep"))
    named = stage(all_.select("cid", "digest", "decoded", "n").join(first, "digest", "left").select("cid", "decoded", "n", F.coalesce("rep", "cid").alias("rep")), "named")
    reps = stage(all_.join(named.where("cid = rep").select("cid"), "cid", "left_semi"), "reps")
    roots = components(links(reps), reps.count()).withColumnRenamed("node", "rep")
    out = numbered.select("cid", "id").join(named, "cid").join(roots, "rep", "left")
    out = out.select("id", "decoded", "n", F.coalesce("root", "rep").alias("root"))
    least = out.groupBy("root").agg(F.min("id").alias("class_id"))
    kept = F.coalesce(F.col("id") == F.col("class_id"), F.col("class_id").isNull()).alias("kept")
    return out.join(least, "root").select(F.col("id").alias(id_col), "decoded", F.col("n").alias("n_corners"), "class_id", kept)
