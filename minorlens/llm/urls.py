"""URL filter by propagation over the host graph, in DataFrame functions alone.

Hosts are linked by the hyperlinks of their pages and to their parent domains. A
personalised PageRank spreads trust from allowed seeds along the links; distrust
spreads from blocked seeds against them. A host whose distrust outweighs its trust is
blocked, unless a rule on host and path decides.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from minorlens.llm.common import fresh, stage, unstage
from minorlens.llm.decontam import LOWER, UPPER

#: Share that follows a link, rounds, rounds between stagings, distrust per trust from which a host is blocked.
DAMPING, ROUNDS, STAGE_EVERY, BLOCK_RATIO = 0.85, 12, 4, 1.0
HREF = r"""(?i)\bhref\s*=\s*["']?([^"'\s>]+)"""

Rules = list[tuple[str, str, str]]


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def matched_rule(host: Column, path: Column, rules: Rules) -> Column:
    """struct(rule, verdict) of the longest rule that fits; null without one.

    A rule (verdict, host, path) fits its host and all its subdomains.
    """
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, on, start in sorted(rules, key=lambda r: len(r[1]) + len(r[2])):
        fits = ((host == on) | F.endswith(host, F.lit(f".{on}"))) & F.startswith(path, F.lit(start))
        out = F.when(fits, F.struct(F.lit(on + start).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def host_edges(pages: DataFrame, host_col: str, html_col: str) -> DataFrame:
    """(src, dst, w): hyperlinks between different hosts, and each host with its parent domains."""
    links = pages.select(F.col(host_col).alias("src"), F.explode(F.regexp_extract_all(F.coalesce(F.col(html_col), F.lit("")), F.lit(HREF), F.lit(1))).alias("href"))
    links = links.where(F.col("href").contains("://")).select("src", host_of(F.col("href")).alias("dst"))
    links = links.where((F.col("src") != "") & (F.col("dst") != "") & (F.col("src") != F.col("dst"))).groupBy("src", "dst").agg(F.count("*").alias("w"))
    labels = F.split("name", r"\.")
    seen = pages.select(F.col(host_col).alias("name")).union(links.select("dst")).where(F.col("name") != "").distinct()
    deep = seen.where(F.size(labels) > 2)
    # each host under x.y links to the name without its first label, and back, down to two labels
    up = deep.select("name", F.explode(F.sequence(F.lit(1), F.size(labels) - 2)).alias("k"), labels.alias("l"))
    up = up.select(F.concat_ws(".", F.slice("l", F.col("k"), F.size("l"))).alias("src"), F.concat_ws(".", F.slice("l", F.col("k") + 1, F.size("l"))).alias("dst")).distinct()
    tree = up.select("src", "dst").union(up.select("dst", "src")).withColumn("w", F.lit(1).cast("long"))
    return links.union(tree).groupBy("src", "dst").agg(F.sum("w").alias("w"))


def propagate(edges: DataFrame, seeds: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """(host, trust, distrust): mass after so many rounds from seeds (host, trust, distrust).

    Either kind of mass starts and restarts on its seeds in proportion to their
    weights. What a host without links holds is lost, not handed round.
    """
    kinds = lambda t, d: F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), *c) for k, c in (("trust", t), ("distrust", d))])).alias("e")
    both = edges.select("w", kinds([F.col("src").alias("a"), F.col("dst").alias("b")], [F.col("dst").alias("a"), F.col("src").alias("b")])).select("e.kind", "e.a", "e.b", "w")
    out_weight = both.groupBy("kind", "a").agg(F.sum("w").alias("total"))
    both = stage(both.join(out_weight, ["kind", "a"]).select("kind", "a", "b", (F.col("w") / F.col("total")).alias("share")), "links")
    start = seeds.select("host", kinds([F.col("trust").alias("m")], [F.col("distrust").alias("m")])).select(F.col("e.kind").alias("kind"), "host", F.col("e.m").alias("m")).where("m > 0")
    sums = start.groupBy("kind").agg(F.sum("m").alias("all"))  # two rows
    start = stage(start.join(F.broadcast(sums), "kind").select("kind", "host", (F.col("m") / F.col("all")).alias("m")), "seeds")
    mass, old = start, None
    for k in range(1, rounds + 1):
        moved = both.join(mass.withColumnRenamed("host", "a"), ["kind", "a"])
        moved = moved.select("kind", F.col("b").alias("host"), (F.col("m") * F.col("share") * DAMPING).alias("m"))
        mass = moved.union(start.select("kind", "host", F.col("m") * (1 - DAMPING))).groupBy("kind", "host").agg(F.sum("m").alias("m"))
        if k % STAGE_EVERY == 0 or k == rounds:
            mass = stage(mass, "mass")
            if old is not None:
                unstage(old)
            old = mass
    unstage(both)
    unstage(start)
    of = lambda kind: F.sum(F.when(F.col("kind") == kind, F.col("m")).otherwise(0.0)).alias(kind)
    return mass.groupBy("host").agg(of("trust"), of("distrust"))


def judge(pages: DataFrame, rules: Rules, url_col: str = "url", html_col: str = "html", block_ratio: float = BLOCK_RATIO) -> DataFrame:
    """pages with host, path, rule, verdict, trust, distrust.

    Seeds are the hosts whose pages the rules allow or block, weighted by pages. A
    page without a rule has its host's verdict: block where distrust is over
    block_ratio times trust, else allow, as for hosts that no mass reaches. Null
    urls and urls without :// have empty host and path and no part in the graph;
    null html has no links; repeated rows are judged alike; an empty table stays
    empty. Columns with the output's names are replaced.
    """
    outputs = ["host", "path", "rule", "verdict", "trust", "distrust"]
    own = [c for c in pages.columns if c.lower() not in outputs]
    url, html = (F.col(c) for c in (url_col, html_col))
    base = pages.select(*own, host_of(url).alias("host"), path_of(url).alias("path"))
    hit, = fresh(base, "hit")
    base = base.withColumn(hit, matched_rule(F.col("host"), F.col("path"), rules))
    by_rule = base.where(F.col(hit).isNotNull() & (F.col("host") != "")).groupBy("host")
    count = lambda v: F.count(F.when(F.col(f"{hit}.verdict") == v, 1)).cast("double")
    seeds = by_rule.agg(count("allow").alias("trust"), count("block").alias("distrust"))
    ranks = propagate(host_edges(base.select("host", html.alias("html")), "host", "html"), seeds)
    out = base.join(ranks, "host", "left")
    trust, distrust = (F.coalesce(F.col(c), F.lit(0.0)) for c in ("trust", "distrust"))
    found = F.when(distrust > trust * block_ratio, "block").otherwise("allow")
    return out.select(*own, "host", "path", F.col(f"{hit}.rule").alias("rule"), F.coalesce(F.col(f"{hit}.verdict"), found).alias("verdict"), trust.alias("trust"), distrust.alias("distrust"))
