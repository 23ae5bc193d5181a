"""Crowded keys of the image tables."""

import numpy as np

from minorlens.llm import media
from minorlens.llm.neardup import components


def test_links_between_images_that_share_only_crowded_keys(spark):
    """Images 8 and 9 match, but meet only in keys of all ten images, one of which has more of the others."""
    dice = np.random.Generator(np.random.Philox(3))
    common = dice.integers(-(2**31), 2**31, (3, 2))
    alike, spots = dice.integers(-(2**31), 2**31, (8, 4)), dice.uniform(20, 200, (8, 2))
    rows = []
    for cid in range(10):
        words, places = [], []
        for k in range(3 if cid < 8 else 2):  # two parts of all, the rest of its own
            words.append([*common[k], *dice.integers(-(2**31), 2**31, 2)])
            places.append([*dice.uniform(20, 200, 2), 1, 0])
        if cid >= 8:
            for w, spot in zip(alike, spots):
                words.append([w[0] ^ (cid - 8), w[1], w[2] ^ (cid - 8), w[3]])  # no two parts in sequence are equal
                places.append([*spot, 1, 0])
        parts = np.array(words, np.int64).astype(np.int32)
        rows.append((cid, len(parts), parts.ravel().tolist(), np.array(places, np.float32).tobytes(), parts.tobytes()))
    images = spark.createDataFrame([(c, n, p, bytearray(q), bytearray(s)) for c, n, p, q, s in rows], "cid long, n int, parts array<int>, places binary, strings binary")
    found = {(min(r), max(r)) for r in media.links(images).collect()}
    assert found == {(8, 9)}
    assert {r["root"] for r in components(spark.createDataFrame(list(found), "a long, b long"), 10).collect()} == {8}
