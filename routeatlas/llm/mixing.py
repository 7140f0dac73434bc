"""Mixing sources to target weights by hierarchical budgeting (DataFrame functions only).

Leaves are (domain, language, source). A node's capacity is what its leaves hold times the most
epochs. The token budget flows down: at each node the children share it by weight; a child
never gets more than its capacity, and what it can't take goes to its siblings by weight (water
filling, solved in one window over the children sorted by capacity over weight). Only what all
siblings together can't take is missing at the parent, where it was already given to the parent's siblings, since a
parent's capacity is the sum of its children's. So shortages go to siblings before ancestors.

A leaf's budget is spent on seeded epochs: whole epochs take every document once, the last takes the
prefix of the leaf's documents in the order of md5(seed:leaf epoch:doc_id) while their tokens fit.
The cut is found from 4096 ranges of that hash, summed before the one range that holds the cut is sorted, so a leaf that
holds a third of all rows is never in one task. A document's copies then follow from its leaf and its hash alone.

Tokens are the runs of non-blank characters. Defined results: null text has no tokens; null
languages or sources are a leaf of their own; leaves without tokens are kept once; rows that share a
doc_id have the same hash and stay or go together; missing or non-positive weights count as 1; an empty
table gives no rows. Other columns are carried or ignored, names may clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from routeatlas.functions.lineage import written

SEED = 20
MAX_EPOCHS = 2
SHARE = 0.9
#: The target weights of the query (by domain, by language, by source); unnamed: 1.
WEIGHTS = {"domain": {"even": 2.0, "odd": 1.0}, "lang": {"en": 4.0, "fr": 2.0, "de": 2.0, "es": 1.0}, "source": {}}
LEVELS = ("domain", "lang", "source")


def source_domain(source: Column) -> Column:
    """The domain of a source: parity of the number in its name, 'other' without one."""
    n = F.nullif(F.regexp_extract(source, r"[0-9]$", 0), F.lit(""))
    return F.when(n.isNull(), "other").when(n.cast("int") % 2 == 0, "even").otherwise("odd")


def tokens(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long"), F.lit(0).cast("long"))


def _weight(level: str, weights: dict[str, dict[str, float]]) -> Column:
    out = F.lit(1.0)
    for name, w in weights.get(level, {}).items():
        if w > 0:
            out = F.when(F.col(level) == name, F.lit(float(w))).otherwise(out)
    return out


def leaf_budgets(leaves: DataFrame, budget: Column, weights: dict, max_epochs: int) -> DataFrame:
    """(domain, lang, source, tokens, budget) from leaves with tokens; budget: the whole mix's tokens."""
    out = leaves.withColumn("cap", F.col("tokens") * F.lit(float(max_epochs)))
    shares: DataFrame | None = None
    for depth, level in enumerate(LEVELS):
        own, above = list(LEVELS[: depth + 1]), list(LEVELS[:depth])
        nodes = out.groupBy(*own).agg(F.sum("cap").alias("cap")).withColumn("w", _weight(level, weights))
        if shares is None:
            nodes = nodes.withColumn("given", F.least(budget, F.sum("cap").over(W.partitionBy(F.lit(0)))))
        else:
            up = shares.select(*[F.col(c).alias(f"__{c}") for c in above], "given")
            on = F.lit(True)
            for c in above:
                on = on & F.col(c).eqNullSafe(F.col(f"__{c}"))
            nodes = nodes.join(up, on).drop(*[f"__{c}" for c in above])
        group = [F.col(c) for c in above] or [F.lit(0)]
        fill = W.partitionBy(*group).orderBy(F.col("cap") / F.col("w"), F.col(level).asc_nulls_first())
        before = F.coalesce(F.sum("cap").over(fill.rowsBetween(W.unboundedPreceding, -1)), F.lit(0.0))
        weight_left = F.sum("w").over(fill.rowsBetween(0, W.unboundedFollowing))
        nodes = nodes.withColumn("level", (F.col("given") - before) / weight_left)
        # the first child that isn't full sets the water level for itself and all after it
        water = F.first(F.when(F.col("cap") > F.col("level") * F.col("w"), F.col("level")), ignorenulls=True).over(fill.rowsBetween(W.unboundedPreceding, 0))
        nodes = nodes.withColumn("given", F.coalesce(F.least(F.col("cap"), water * F.col("w")), F.col("cap")))
        shares = nodes.select(*own, "given")
    on = F.lit(True)
    got = shares.select(*[F.col(c).alias(f"__{c}") for c in LEVELS], "given")
    for c in LEVELS:
        on = on & F.col(c).eqNullSafe(F.col(f"__{c}"))
    return leaves.join(got, on).select(*LEVELS, "tokens", F.floor(F.round("given", 4)).cast("long").alias("budget"))


def plan(docs: DataFrame, weights: dict = WEIGHTS, share: float = SHARE, max_epochs: int = MAX_EPOCHS, seed: int = SEED, domain: Column | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> tuple[DataFrame, DataFrame]:
    """(per-row plan, per-leaf plan). Rows: doc_id, domain, lang, source, tokens, copies. Leaves: budget, whole epochs, cut.

    share: the mix's tokens over the tokens there are.
    """
    source = F.col(source_col).cast("string")
    narrow = docs.select(
        F.col(id_col).alias("doc_id"), (source_domain(source) if domain is None else domain).alias("domain"), F.col(lang_col).cast("string").alias("lang"), source.alias("source"), tokens(F.col(text_col)).alias("tokens"),
    )
    narrow = written(narrow)
    leaves = written(narrow.groupBy(*LEVELS).agg(F.sum("tokens").alias("tokens")))
    total = leaves.agg(F.sum("tokens")).first()[0] or 0
    budgets = leaf_budgets(leaves, F.lit(float(total) * share), weights, max_epochs)
    whole = F.when(F.col("tokens") > 0, F.floor(F.col("budget") / F.col("tokens"))).otherwise(F.lit(1)).cast("long")
    budgets = written(budgets.withColumn("epochs", whole).withColumn("rest", F.when(F.col("tokens") > 0, F.col("budget") - F.col("epochs") * F.col("tokens")).otherwise(F.lit(0)).cast("long")))

    leaf = budgets.select(*[F.col(c).alias(f"__{c}") for c in LEVELS], F.col("tokens").alias("leaf_tokens"), "epochs", "rest")
    on = F.lit(True)
    for c in LEVELS:
        on = on & F.col(c).eqNullSafe(F.col(f"__{c}"))
    order = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("epochs").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).cast("binary"))
    dealt = narrow.join(leaf, on).drop(*[f"__{c}" for c in LEVELS]).withColumn("h", order).withColumn("range", F.substring("h", 1, 3))
    ranges = dealt.groupBy(*LEVELS, "range", "rest").agg(F.sum("tokens").alias("n"))
    w = W.partitionBy(*LEVELS).orderBy("range")
    ranges = ranges.withColumn("upto", F.sum("n").over(w))
    # the first range whose sum passes the rest holds the cut; without one everything fits
    edge = ranges.where(F.col("upto") > F.col("rest")).groupBy(*LEVELS).agg(F.min(F.struct("range", (F.col("upto") - F.col("n")).alias("before"))).alias("e"))
    edge = written(edge.select(*[F.col(c).alias(f"__{c}") for c in LEVELS], F.col("e.range").alias("edge"), F.col("e.before").alias("before")))
    inside = dealt.join(edge, on & (F.col("range") == F.col("edge")))
    run = F.sum("tokens").over(W.partitionBy(*LEVELS).orderBy("h").rangeBetween(W.unboundedPreceding, 0))
    # up to the first document that passes: everything before it in hash order stays
    passed = inside.withColumn("run", run + F.col("before")).where(F.col("run") > F.col("rest")).groupBy(*LEVELS).agg(F.min("h").alias("cut"))
    cuts = written(passed.select(*[F.col(c).alias(f"__{c}") for c in LEVELS], "cut"))
    out = dealt.join(cuts, on, "left").drop(*[f"__{c}" for c in LEVELS])
    more = F.when(F.col("leaf_tokens") == 0, 0).when(F.col("cut").isNull() | (F.col("h") < F.col("cut")), 1).otherwise(0)
    rows = out.select("doc_id", *LEVELS, "tokens", (F.col("epochs") + more).cast("long").alias("copies"))
    leafs = budgets.join(cuts, on, "left").drop(*[f"__{c}" for c in LEVELS])
    return rows, leafs


def mix(docs: DataFrame, seed: int = SEED, domain: Column | None = None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source", **how) -> DataFrame:
    """docs with every row repeated as often as the plan says; rows without a copy go.

    The leaves' plan decides on each row from its own hash, so texts aren't shuffled (the leaf table is joined; it has
    one row for each leaf, and Spark broadcasts it only below its size threshold).
    """
    _, leaves = plan(docs, seed=seed, domain=domain, id_col=id_col, text_col=text_col, lang_col=lang_col, source_col=source_col, **how)
    names = {c: f"__mix_{c}" for c in LEVELS}
    leaf = written(leaves).select(*[F.col(c).alias(n) for c, n in names.items()], F.col("tokens").alias("__mix_tokens"), F.col("epochs").alias("__mix_epochs"), F.col("cut").alias("__mix_cut"))
    source = F.col(source_col).cast("string")
    keys = {"domain": source_domain(source) if domain is None else domain, "lang": F.col(lang_col).cast("string"), "source": source}
    on = F.lit(True)
    for c, n in names.items():
        on = on & keys[c].eqNullSafe(F.col(n))
    h = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("__mix_epochs").cast("string"), F.coalesce(F.col(id_col).cast("string"), F.lit(""))).cast("binary"))
    more = F.when(F.col("__mix_tokens") == 0, 0).when(F.col("__mix_cut").isNull() | (h < F.col("__mix_cut")), 1).otherwise(0)
    out = docs.join(leaf, on).withColumn("__mix_copies", (F.col("__mix_epochs") + more).cast("int")).where("__mix_copies > 0")
    return out.select(*[F.col(c) for c in docs.columns], F.explode(F.sequence(F.lit(1), F.col("__mix_copies"))).alias("__mix_copy")).drop("__mix_copy")


def op5_source_mixing(spark, sf_dir: str) -> DataFrame:
    """Per document its leaf, tokens and copies in the mix; documents outside have 0 copies."""
    return plan(spark.read.parquet(f"{sf_dir}/documents.parquet"))[0]


def _sql() -> str:
    def weight(level: str) -> str:
        arms = " ".join(f"WHEN {level} = '{k}' THEN {float(v)}" for k, v in WEIGHTS[level].items())
        return f"CASE {arms} ELSE 1.0 END::DOUBLE" if arms else "1.0::DOUBLE"

    parts = [
        r"r AS (SELECT doc_id, CASE WHEN regexp_extract(source, '[0-9]$', 0) IN ('0','2','4','6','8') THEN 'even' WHEN regexp_extract(source, '[0-9]$', 0) IN ('1','3','5','7','9') THEN 'odd' ELSE 'other' END AS domain, lang, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS tokens FROM documents)",
        "f AS (SELECT domain, lang, source, sum(tokens)::BIGINT AS tokens FROM r GROUP BY ALL)",
    ]
    for d, level in enumerate(LEVELS):
        own, above = ", ".join(LEVELS[: d + 1]), list(LEVELS[:d])
        group = f"PARTITION BY {', '.join(above)}" if above else ""
        given = f"(SELECT least(sum(tokens)::DOUBLE * {SHARE}, sum(tokens)::DOUBLE * {MAX_EPOCHS}) FROM f)"
        up = f"JOIN g{d - 1} u ON {' AND '.join(f'n.{c} IS NOT DISTINCT FROM u.{c}' for c in above)}" if above else ""
        parts.append(f"n{d} AS (SELECT n.*, {'u.given' if above else given} AS given FROM (SELECT {own}, sum(tokens)::DOUBLE * {MAX_EPOCHS} AS cap, {weight(level)} AS w FROM f GROUP BY {own}) n {up})")
        over = f"{group} ORDER BY cap / w, {level} NULLS FIRST"
        parts.append(f"l{d} AS (SELECT *, (given - coalesce(sum(cap) OVER ({over} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(w) OVER ({over} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lev FROM n{d})")
        parts.append(f"w{d} AS (SELECT *, first_value(CASE WHEN cap > lev * w THEN lev END IGNORE NULLS) OVER ({over} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS water FROM l{d})")
        parts.append(f"g{d} AS (SELECT {own}, coalesce(least(cap, water * w), cap) AS given FROM w{d})")
    same = " AND ".join(f"x.{c} IS NOT DISTINCT FROM y.{c}" for c in LEVELS)
    parts.append(f"b AS (SELECT x.*, floor(round(y.given, 4))::BIGINT AS budget FROM f x JOIN g2 y ON {same})")
    parts.append("e AS (SELECT *, CASE WHEN tokens > 0 THEN budget // tokens ELSE 1 END AS epochs, CASE WHEN tokens > 0 THEN budget % tokens ELSE 0 END AS rest FROM b)")
    parts.append(f"h AS (SELECT x.*, y.tokens AS leaf_tokens, y.epochs, y.rest, md5(concat_ws(':', '{SEED}', y.epochs::VARCHAR, coalesce(x.doc_id::VARCHAR, ''))) AS h FROM r x JOIN e y ON {same})")
    parts.append("c AS (SELECT *, max(CASE WHEN run > rest THEN 1 ELSE 0 END) OVER (PARTITION BY domain, lang, source ORDER BY h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS over FROM (SELECT *, sum(tokens) OVER (PARTITION BY domain, lang, source ORDER BY h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS run FROM h))")
    return f"WITH {', '.join(parts)} SELECT doc_id, domain, lang, source, tokens, (epochs + CASE WHEN leaf_tokens = 0 THEN 0 WHEN over = 0 THEN 1 ELSE 0 END)::BIGINT AS copies FROM c"


OP5_SQL = _sql()
