"""Mixing sources to target weights (operator 7), in DataFrame operations only.

Sources hang in a tree: domain, language, source. A token budget flows down the tree. Each
node hands its share to its children in proportion to their weights, but to none more than
what its leaves can supply in ``max_epochs`` passes; what a child can't take goes to its
siblings first, and only a whole subtree that runs short passes the rest up, where the
siblings of the ancestor take it. Each split is the closed form of that filling: children
in the order of supply over weight, with running sums, so there is no iteration.

A leaf then takes whole epochs and a prefix of the tokens of one more. The order of an epoch
is a hash of seed, epoch and document, so it doesn't depend on partitions. Prefixes are cut
through two levels of hash buckets, so that no task orders a whole leaf, only the one bucket
where the budget runs out; of the document on which it runs out, the tokens that still fit
are taken, so that a leaf takes its budget to the token.

Null languages and sources are leaves of their own. Null and empty texts have no tokens and
come with the prefix in which their hash lies. Rows that repeat a ``doc_id`` follow one
another in the order. Weights of nodes that aren't named are the supply
to the power ``temper``; a weight of zero takes nothing. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, staged

LEVELS = ("domain", "lang", "source")
BUCKETS = 256
#: Target weights of the query: ten domains alike, whatever they supply; below, supply to the power ``temper``.
TARGETS = {(f"domain{d}",): 1.0 for d in range(10)}


def default_domain(source: Column) -> Column:
    """The domain of a source where the caller has no map: its first digit, else its first letter."""
    digit = F.regexp_extract(source, "([0-9])", 1)
    return F.concat(F.lit("domain"), F.coalesce(F.when(digit != "", digit), F.substring(source, 1, 1), F.lit("-")))


def _filled(nodes: DataFrame, parent: list[str]) -> DataFrame:
    """Splits ``budget`` over the rows of each parent by ``weight``, none over ``supply``: column ``share``."""
    live = nodes.withColumn("_ratio", F.when(F.col("weight") > 0, F.col("supply") / F.col("weight")).otherwise(F.lit(None)))
    whole = Window.partitionBy(*parent)
    before = whole.orderBy(F.col("_ratio").asc_nulls_last(), *[F.col(c) for c in LEVELS if c in nodes.columns]).rowsBetween(Window.unboundedPreceding, -1)
    zero = F.lit(0.0)
    live = (
        live.withColumn("_w", F.sum(F.when(F.col("weight") > 0, F.col("weight")).otherwise(zero)).over(whole))
        .withColumn("_taken", F.coalesce(F.sum(F.when(F.col("weight") > 0, F.col("supply")).otherwise(zero)).over(before), zero))
        .withColumn("_gone", F.coalesce(F.sum(F.when(F.col("weight") > 0, F.col("weight")).otherwise(zero)).over(before), zero))
        .withColumn("_level", F.greatest(zero, F.col("budget") - F.col("_taken")) / F.greatest(F.col("_w") - F.col("_gone"), F.lit(1e-300)))
        # the level at which the water stands, at the first child that it doesn't fill; later ones are lower
        .withColumn("_stands", F.max(F.when(F.col("_level") <= F.col("_ratio"), F.col("_level"))).over(whole))
    )
    share = F.when(F.coalesce(F.col("weight"), zero) <= 0, zero).when(F.col("_stands").isNull(), F.col("supply")).otherwise(F.least(F.col("supply"), F.col("_stands") * F.col("weight")))
    return live.withColumn("share", share).drop("_ratio", "_w", "_taken", "_gone", "_level", "_stands")


def budgets(leaves: DataFrame, total: Column, weights: dict[tuple, float] | None = None, temper: float = 0.7, max_epochs: int = 2) -> DataFrame:
    """(domain, lang, source, tokens, budget) from leaves (domain, lang, source, tokens).

    ``weights`` maps paths such as ("domain1",), ("domain1", "en") to weights among siblings.
    """

    def named(depth: int) -> Column:
        found = F.lit(None).cast("double")
        for path, w in (weights or {}).items():
            if len(path) == depth:
                same = F.lit(True)
                for c, v in zip(LEVELS, path):
                    same = same & F.col(c).eqNullSafe(F.lit(v))
                found = F.when(same, F.lit(float(w))).otherwise(found)
        return found

    leaves = leaves.withColumn("supply", F.col("tokens") * float(max_epochs))
    above = leaves.agg((F.coalesce(F.sum("tokens"), F.lit(0)) * total).alias("budget")).select(F.lit(1).alias("_root"), "budget")
    parent: list[str] = []
    for depth in range(1, len(LEVELS) + 1):
        level = list(LEVELS[:depth])
        nodes = leaves.groupBy(*level).agg(F.sum("supply").alias("supply")).withColumn("_root", F.lit(1))
        join = F.lit(True)
        for c in parent:
            join = join & F.col(f"_{c}").eqNullSafe(F.col(c))
        nodes = nodes.join(above, ["_root"]).where(join) if not parent else nodes.drop("_root").join(above, join)
        nodes = nodes.select("_root", *level, "supply", "budget")
        nodes = nodes.withColumn("weight", F.coalesce(named(depth), F.pow("supply", F.lit(temper))))
        above = _filled(nodes, ["_root", *parent]).select("_root", *[F.col(c).alias(f"_{c}") for c in level], F.col("share").alias("budget"))
        parent = level
    join = F.lit(True)
    for c in LEVELS:
        join = join & F.col(f"_{c}").eqNullSafe(F.col(c))
    return leaves.join(above, join).select(*LEVELS, "tokens", "budget")


def mixed(docs: DataFrame, share: float = 0.6, weights: dict[tuple, float] | None = None, temper: float = 0.7, max_epochs: int = 2, seed: int = 7, domain: Column | None = None) -> DataFrame:
    """(doc_id, domain, lang, source, epoch, n_tokens, take): a row for each document and epoch chosen.

    ``share`` is the budget as a share of all tokens; ``take`` are the first tokens of the
    document that are taken, all but for the last one of a leaf.
    """
    rows = docs.select(
        "doc_id",
        (default_domain(F.col("source")) if domain is None else domain).alias("domain"),
        F.col("lang").cast("string").alias("lang"),
        F.col("source").cast("string").alias("source"),
        F.coalesce(F.regexp_count(F.col("text"), F.lit(WORD)), F.lit(0)).cast("long").alias("n_tokens"),
    )
    rows = staged(rows, "counted")
    leaves = staged(rows.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens")), "leaves")
    plan = budgets(leaves, F.lit(float(share)), weights, temper, max_epochs)
    plan = plan.withColumn("_whole", F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens") + 1e-9)).otherwise(F.lit(0)).cast("int"))
    rest = F.col("budget") - F.col("_whole") * F.col("tokens")
    plan = plan.withColumn("_rest", F.when(rest < 1e-6, F.lit(0.0)).otherwise(rest))
    plan = staged(plan.select(*[F.col(c).alias(f"_{c}") for c in LEVELS], "_whole", "_rest"), "plan")

    def of_leaf(left: DataFrame, right: DataFrame) -> Column:
        on = F.lit(True)
        for c in LEVELS:
            on = on & left[c].eqNullSafe(right[f"_{c}"])
        return on

    dealt = rows.join(plan, of_leaf(rows, plan)).drop(*[f"_{c}" for c in LEVELS])
    text = F.concat_ws("|", F.lit(str(seed)), F.col("_whole").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    dealt = dealt.withColumn("_h", F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long"))  # 60 bits
    dealt = dealt.withColumn("_b1", F.shiftright("_h", 52).cast("int")).withColumn("_b2", (F.shiftright("_h", 44) % BUCKETS).cast("int"))
    leaf = list(LEVELS)

    def cut(level: DataFrame, bucket: str) -> DataFrame:
        """Where the rest runs out: the bucket of each leaf, and what is left on entering it."""
        by = Window.partitionBy(*leaf).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
        run = level.withColumn("_ahead", F.coalesce(F.sum("n").over(by), F.lit(0)))
        edge = run.where(F.col("_ahead") <= F.col("_rest")).groupBy(*leaf).agg(F.max(F.struct(bucket, (F.col("_rest") - F.col("_ahead")).alias("left"))).alias("e"))
        return edge.select(*[F.col(c).alias(f"_{c}") for c in leaf], F.col(f"e.{bucket}").alias("_edge"), F.col("e.left").alias("_left"))

    first = cut(dealt.groupBy(*leaf, "_rest", "_b1").agg(F.sum("n_tokens").alias("n")), "_b1")
    first = staged(first, "edges")
    near = dealt.join(first, of_leaf(dealt, first)).drop(*[f"_{c}" for c in leaf])
    inside = near.where("_b1 = _edge").withColumn("_rest", F.col("_left")).drop("_edge", "_left")
    second = staged(cut(inside.groupBy(*leaf, "_rest", "_b2").agg(F.sum("n_tokens").alias("n")), "_b2"), "edges")
    close = inside.join(second, of_leaf(inside, second)).drop(*[f"_{c}" for c in leaf])
    last = Window.partitionBy(*leaf).orderBy("_h", "doc_id", "n_tokens").rowsBetween(Window.unboundedPreceding, -1)
    fine = close.where("_b2 = _edge").withColumn("_room", F.floor(F.col("_left") - F.coalesce(F.sum("n_tokens").over(last), F.lit(0))))
    fine = fine.where("_room >= 1 or (n_tokens = 0 and _room >= 0)").withColumn("take", F.least("n_tokens", F.col("_room")))
    out = ["doc_id", *leaf, "epoch", "n_tokens", "take"]
    whole = dealt.where("_whole > 0").withColumn("epoch", F.explode(F.sequence(F.lit(0), F.col("_whole") - 1)))
    chosen = whole.withColumn("take", F.col("n_tokens")).select(*out)
    for p in (near.where("_b1 < _edge").withColumn("take", F.col("n_tokens")), close.where("_b2 < _edge").withColumn("take", F.col("n_tokens")), fine):
        chosen = chosen.union(p.where("_rest > 0").withColumn("epoch", F.col("_whole")).select(*out))
    return chosen


def keep_mixed(docs: DataFrame, share: float = 0.8, **options) -> DataFrame:
    """The rows of ``docs`` that one pass takes, with all their columns.

    Rows are whole: the document on which a leaf's budget runs out stays if at least half of it fits.
    """
    chosen = mixed(docs, share=share, max_epochs=1, **options).where("2 * take >= n_tokens").select(F.col("doc_id").alias("_kept_id")).distinct()
    return docs.join(chosen, docs["doc_id"].eqNullSafe(chosen["_kept_id"]), "left_semi")


def _level_sql(depth: int, weight: str, above: str, temper: float, epochs: int) -> str:
    """CTE l<depth>: the shares of the nodes of a level."""
    cols = list(LEVELS[:depth])
    up = cols[:-1]
    by = f"PARTITION BY {', '.join(up)}" if up else ""
    on = " AND ".join(f"n.{c} IS NOT DISTINCT FROM a.{c}" for c in up) or "true"
    names = ", ".join(cols)
    order = f"{by} ORDER BY r NULLS LAST, {names} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING"
    return (
        f"n{depth} AS (SELECT {names}, sum(tokens * {float(epochs)}) AS supply FROM leaves GROUP BY {names}), "
        f"w{depth} AS (SELECT n.*, a.budget, {weight.format(supply='supply', temper=temper)} AS w FROM n{depth} n JOIN {above} a ON {on}), "
        f"r{depth} AS (SELECT *, CASE WHEN w > 0 THEN supply / w END AS r FROM w{depth}), "
        f"s{depth} AS (SELECT *, sum(w) OVER ({by}) AS every, coalesce(sum(CASE WHEN w > 0 THEN supply ELSE 0 END) OVER ({order}), 0) AS taken, coalesce(sum(w) OVER ({order}), 0) AS gone FROM r{depth}), "
        f"t{depth} AS (SELECT *, greatest(0.0, budget - taken) / greatest(every - gone, 1e-300) AS lvl FROM s{depth}), "
        f"u{depth} AS (SELECT *, max(CASE WHEN lvl <= r THEN lvl END) OVER ({by}) AS stands FROM t{depth}), "
        f"l{depth} AS (SELECT {names}, CASE WHEN w <= 0 THEN 0.0 WHEN stands IS NULL THEN supply ELSE least(supply, stands * w) END AS budget FROM u{depth})"
    )


def mixed_sql(share: float = 0.6, targets: dict[tuple, float] = TARGETS, temper: float = 0.7, max_epochs: int = 2, seed: int = 7) -> str:
    """DuckDB twin of ``mixed`` over documents, with target weights of domains."""
    plain = "CASE WHEN {supply} > 0 THEN pow({supply}, {temper}) ELSE 0.0 END"
    named = "CASE domain " + " ".join(f"WHEN '{path[0]}' THEN {w}" for path, w in targets.items()) + f" ELSE {plain} END"
    leaf = ", ".join(LEVELS)
    same = " AND ".join(f"d.{c} IS NOT DISTINCT FROM p.{c}" for c in LEVELS)
    return (
        "WITH d AS (SELECT doc_id, 'domain' || coalesce(nullif(regexp_extract(source, '([0-9])', 1), ''), substr(source, 1, 1), '-') AS domain, lang, source, "
        r"CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS n FROM documents), "
        f"leaves AS (SELECT {leaf}, sum(n) AS tokens FROM d GROUP BY {leaf}), l0 AS (SELECT sum(tokens) * {share} AS budget FROM leaves), "
        + ", ".join(_level_sql(k, named if k == 1 else plain, f"l{k - 1}", temper, max_epochs) for k in (1, 2, 3))
        + f", p0 AS (SELECT l3.*, tokens, CASE WHEN tokens > 0 THEN CAST(floor(budget / tokens + 1e-9) AS INTEGER) ELSE 0 END AS whole FROM l3 JOIN leaves q ON {' AND '.join(f'l3.{c} IS NOT DISTINCT FROM q.{c}' for c in LEVELS)}), "
        "p AS (SELECT *, CASE WHEN budget - whole * tokens < 1e-6 THEN 0.0 ELSE budget - whole * tokens END AS rest FROM p0), "
        f"e AS (SELECT d.*, whole, rest, CAST(('0x' || substr(md5('{seed}|' || whole || '|' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15)) AS BIGINT) AS h FROM d JOIN p ON {same}), "
        f"f AS (SELECT *, floor(rest - coalesce(sum(n) OVER (PARTITION BY {leaf} ORDER BY h, doc_id, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS room FROM e) "
        f"SELECT doc_id, {leaf}, CAST(unnest(range(0, whole)) AS INTEGER) AS epoch, n AS n_tokens, n AS take FROM e WHERE whole > 0 "
        f"UNION ALL SELECT doc_id, {leaf}, whole, n, CAST(least(n, room) AS BIGINT) FROM f WHERE rest > 0 AND (room >= 1 OR (n = 0 AND room >= 0))"
    )
