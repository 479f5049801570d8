"""Mixing sources to target weights by hierarchical budgeting, in DataFrame operations only.

Every row belongs to a leaf (domain, language, source). A token budget is dealt
from the root by integer weights. A child never gets more than its subtree can
give (its tokens times the most epochs); what it cannot take goes to its
siblings by their weights, and only what the siblings cannot take either stays
with the ancestors, because their share was limited by the same capacity. Each
leaf then takes whole epochs and a token-prefix of the next one, in an order
seeded per epoch.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tilegraph.llm.common import checkpointed

#: Leaves up to this number are broadcast to the documents; beyond it they are joined.
MOST_BROADCAST_LEAVES = 20_000

LEVELS = ("__domain", "__lang", "__source")
#: Steps of two hexadecimal digits by which the end of a leaf's prefix is narrowed down.
DIGITS = 2


def default_domain() -> Column:
    """A source's domain: its trailing number modulo 4; "none" without a number."""
    digits = F.regexp_extract(F.col("source"), "([0-9]{1,9})$", 1)
    return F.when(F.length(digits) > 0, F.concat(F.lit("d"), (digits.cast("long") % 4).cast("string"))).otherwise(F.lit("none"))


def default_tokens() -> Column:
    """Estimated tokens of a text: a quarter of its code points, rounded up; null has none."""
    return F.ceil(F.coalesce(F.length("text"), F.lit(0)) / 4).cast("long")


def _weight(level: str, weights: dict[str, int]) -> Column:
    out = F.lit(weights.get("*", 1))
    for key, w in sorted(weights.items()):
        if key != "*":
            out = F.when(F.col(level) == key, F.lit(w)).otherwise(out)
    return out.cast("long")


def water_fill(children: DataFrame, parents: list[str], order: list[str]) -> DataFrame:
    """Add ``grant`` to ``children(parents.., order.., w, cap, budget)``.

    Per parent: the largest common level x with sum(min(cap, w * x)) <= budget,
    found by sorting children by cap / w; the rest of the division is rounded
    down, so at most one token a child is not dealt. Children of weight 0 get
    nothing. The rows are sums by child, never documents.
    """
    big = "decimal(20,0)"
    by = Window.partitionBy(*parents) if parents else Window.partitionBy(F.lit(1))
    rank = by.orderBy((F.col("cap").cast("double") / F.greatest(F.col("w"), F.lit(1))), *order)
    c = children.withColumn("__cap", F.when(F.col("w") > 0, F.col("cap")).otherwise(0))
    c = c.withColumn("__before", F.sum("__cap").over(rank.rowsBetween(Window.unboundedPreceding, -1)))
    c = c.withColumn("__before", F.coalesce("__before", F.lit(0)))
    c = c.withColumn("__w_left", F.sum("w").over(rank.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
    c = c.withColumn("__left", F.greatest(F.col("budget") - F.col("__before"), F.lit(0)))
    short = (F.col("__left").cast(big) * F.col("w").cast(big)) < (F.col("__cap").cast(big) * F.col("__w_left").cast(big))
    c = c.withColumn("__n", F.row_number().over(rank)).withColumn("__open", F.when(short & (F.col("w") > 0), F.col("__n")))
    first = F.min("__open").over(by)
    at_first = F.col("__n") == first
    c = c.withColumn("__rest", F.max(F.when(at_first, F.col("__left"))).over(by)).withColumn("__w_rest", F.max(F.when(at_first, F.col("__w_left"))).over(by))
    c = c.withColumn("__first", first)
    shared = F.expr("cast((cast(__rest as decimal(20,0)) * cast(w as decimal(18,0))) div greatest(__w_rest, 1) as bigint)")
    grant = F.when(F.col("w") == 0, 0).when(F.col("__first").isNull() | (F.col("__n") < F.col("__first")), F.col("__cap")).otherwise(
        F.least(F.col("__cap"), shared)
    )
    return c.withColumn("grant", grant.cast("long")).drop("__cap", "__before", "__w_left", "__left", "__n", "__open", "__rest", "__w_rest", "__first")


def leaf_grants(leaves: DataFrame, weights: dict[str, dict[str, int]], budget_percent: int, max_epochs: int) -> DataFrame:
    """(domain, lang, source, tokens, grant) from (.., tokens): three rounds of ``water_fill``.

    A leaf with a weight of 0 on its way to the root can take nothing, so nothing
    of it counts as capacity of its ancestors.
    """
    open_way = [_weight(level, weights.get(level.strip("_"), {})) > 0 for level in LEVELS]
    capped = leaves.withColumn("cap", F.when(open_way[0] & open_way[1] & open_way[2], F.col("tokens") * max_epochs).otherwise(0))
    total = leaves.agg(F.expr(f"cast(coalesce(sum(tokens), 0) * {budget_percent} div 100 as bigint)").alias("budget"))
    budgets, parents = total, []
    for level in LEVELS:
        keys = [*parents, level]
        sums = capped.groupBy(*keys).agg(F.sum("cap").alias("cap"), F.sum("tokens").alias("tokens"))
        sums = sums.withColumn("w", _weight(level, weights.get(level.strip("_"), {})))
        sums = sums.join(budgets, parents) if parents else sums.join(F.broadcast(budgets))
        filled = water_fill(sums, parents, [level])
        budgets, parents = filled.select(*keys, F.col("grant").alias("budget")), keys
    return filled.select(*LEVELS, "tokens", "grant")


def _order_key(seed: int, epoch: Column) -> Column:
    """Place in the order of an epoch: rows of one doc_id follow each other by text."""
    drawn = F.md5(F.concat_ws(":", F.lit(seed), epoch, F.coalesce(F.col("__doc").cast("string"), F.lit("null"))))
    return F.concat(drawn, F.col("__digest"))


def _cut(narrow: DataFrame, near) -> DataFrame:
    """(levels, __below, __upto): the part of an epoch a leaf takes ends in the range ``__below`` at the key ``__upto``.

    The running sum of tokens is walked digit by digit: a leaf has at most 256
    partial sums a step, and only the rows of its last range are sorted. ``near``
    marks tables of one row a leaf, which stay small, for a broadcast.
    """
    at, found = narrow.where("__part > 0").withColumns({"__below": F.lit(""), "__before": F.lit(0).cast("long")}), None
    edge = [F.col(k) == F.col(f"e{k}") for k in LEVELS]
    for digits in range(1, DIGITS + 1):
        sums = at.groupBy(*LEVELS, "__part", "__before", F.substring("__key", 1, 2 * digits).alias("__range")).agg(F.sum("__tokens").alias("t"))
        run = Window.partitionBy(*LEVELS).orderBy("__range").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        over = sums.withColumn("upto", F.col("__before") + F.sum("t").over(run)).where("upto > __part")
        found = over.groupBy(*LEVELS).agg(F.min_by(F.struct("__range", (F.col("upto") - F.col("t")).alias("before")), "__range").alias("e"))
        found = checkpointed(found.select(*(F.col(k).alias(f"e{k}") for k in LEVELS), F.col("e.__range").alias("__edge"), F.col("e.before").alias("__start")))
        at = narrow.where("__part > 0").join(near(found), [*edge, F.col("__key").startswith(F.col("__edge"))]).withColumnRenamed("__start", "__before").drop(*(f"e{k}" for k in LEVELS))
    peers = Window.partitionBy(*LEVELS).orderBy("__key").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    fits = at.withColumn("__sum", F.col("__before") + F.sum("__tokens").over(peers)).where("__sum <= __part")
    last = fits.groupBy(*LEVELS).agg(F.max("__key").alias("__upto"))
    named = found.select(*(F.col(f"e{k}").alias(k) for k in LEVELS), F.col("__edge").alias("__below"))
    return named.join(near(last), list(LEVELS), "left")


def _free(name: str, taken: list[str]) -> str:
    while name.lower() in {t.lower() for t in taken}:
        name += "_"
    return name


def mixed(
    docs: DataFrame, weights: dict[str, dict[str, int]] | None = None, budget_percent: int = 60, max_epochs: int = 2, seed: int = 7,
    domain: Column | None = None, tokens: Column | None = None,
) -> DataFrame:
    """Rows of ``docs`` repeated by epoch, all columns as they were, plus __epoch, __tokens and the three levels.

    ``weights`` has integers (0 to 1,000,000) by key for "domain", "lang" and
    "source"; "*" is the default, 1 unless given; 0 shuts a subtree out. The budget
    is ``budget_percent`` of all tokens. A leaf takes grant div tokens whole epochs,
    then documents of the next epoch while their running sum fits in the remainder.
    Null keys form the leaf "none"; a null or empty text has no tokens and is taken
    with every epoch begun before the prefix ends. Rows equal in doc_id and text
    are taken together or not at all, and count each. An added column whose name
    ``docs`` has already gets an underscore behind it. An empty table gives an empty
    result. Passes after the first read a narrow table of keys and token counts.
    """
    keys = {
        "__domain": F.coalesce(domain if domain is not None else default_domain(), F.lit("none")),
        "__lang": F.coalesce("lang", F.lit("none")), "__source": F.coalesce("source", F.lit("none")),
        "__tokens": (tokens if tokens is not None else default_tokens()).cast("long"), "__doc": F.col("doc_id").cast("long"), "__digest": F.md5(F.coalesce("text", F.lit(""))),
    }
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row"), *(v.alias(k) for k, v in keys.items()))
    narrow = checkpointed(rows.drop("__row"))
    leaves = narrow.groupBy(*LEVELS).agg(F.sum("__tokens").alias("tokens"))
    granted = checkpointed(leaf_grants(leaves, weights or {}, budget_percent, max_epochs))
    shut = _weight("__domain", (weights or {}).get("domain", {})) * _weight("__lang", (weights or {}).get("lang", {})) * _weight("__source", (weights or {}).get("source", {})) == 0
    whole = F.when(shut, 0).when(F.col("tokens") > 0, F.expr("grant div tokens")).otherwise(F.lit(max_epochs)).cast("long")
    plan = granted.select(*(F.col(k).alias(f"p{k}") for k in LEVELS), whole.alias("__whole"), F.when(F.col("tokens") > 0, F.col("grant") % F.col("tokens")).otherwise(0).alias("__part"))
    on_plan = [F.col(k) == F.col(f"p{k}") for k in LEVELS]
    near = (lambda d: F.broadcast(d)) if granted.count() <= MOST_BROADCAST_LEAVES else (lambda d: d)

    def placed(df: DataFrame) -> DataFrame:
        return df.join(near(plan), on_plan).drop(*(f"p{k}" for k in LEVELS)).withColumn("__key", _order_key(seed, F.col("__whole")))

    cut = checkpointed(_cut(placed(narrow), near)).select(*(F.col(k).alias(f"c{k}") for k in LEVELS), "__below", "__upto")
    met = placed(rows).join(near(cut), [F.col(k) == F.col(f"c{k}") for k in LEVELS], "left")
    begun = (F.col("__part") > 0) & ((F.col("__key") < F.col("__below")) | (F.col("__key") <= F.col("__upto")))
    copies = met.withColumn("__n", F.col("__whole") + F.when(begun, 1).otherwise(0)).where("__n > 0")
    copies = copies.withColumn("__epoch", F.explode(F.sequence(F.lit(0).cast("long"), F.col("__n") - 1)))
    out, added = [F.col("__row").getField(c).alias(c) for c in docs.columns], []
    for name in ("__epoch", "__tokens", *LEVELS):
        added.append(_free(name, [*docs.columns, *added]))
        out.append(F.col(name).alias(added[-1]))
    return copies.select(*out)


#: The production mix of the query.
WEIGHTS = {"domain": {"d0": 4, "d1": 3, "d2": 2, "d3": 1}, "lang": {"en": 5, "de": 2, "fr": 2, "es": 1}, "source": {"*": 1}}


def op5_mixing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mixed(docs, WEIGHTS).select(
        "doc_id", F.col("__domain").alias("domain"), F.col("__lang").alias("lang"), F.col("__source").alias("source"),
        F.col("__epoch").alias("epoch"), F.col("__tokens").alias("n_tokens"),
    )


def _case(level: str, weights: dict[str, dict[str, int]]) -> str:
    given = weights.get(level, {})
    whens = " ".join(f"when '{k}' then {w}" for k, w in given.items() if k != "*")
    return f"(case {level} {whens} else {given.get('*', 1)} end)" if whens else f"({given.get('*', 1)})"


def _level_sql(level: str, keys: list[str], parents: list[str], budgets: str, weights: dict[str, dict[str, int]]) -> str:
    by = f"partition by {', '.join(parents)}" if parents else ""
    order = f"order by cap::double / greatest(w, 1), {level}"
    join = f"join {budgets} using ({', '.join(parents)})" if parents else f"cross join {budgets}"
    k = ", ".join(keys)
    return f"""
{level}_sums as (select {k}, sum(cap)::hugeint as cap, sum(tokens)::hugeint as tokens, {_case(level, weights)}::hugeint as w from leaves group by {k}),
{level}_ranked as (select *, coalesce(sum(cap) over ({by} {order} rows between unbounded preceding and 1 preceding), 0) as before,
  sum(w) over ({by} {order} rows between current row and unbounded following) as w_left,
  row_number() over ({by} {order}) as n from {level}_sums {join}),
{level}_open as (select *, min(case when w > 0 and greatest(budget - before, 0) * w < cap * w_left then n end) over ({by}) as first from {level}_ranked),
{level}_fill as (select {k}, cap, tokens, case when w = 0 then 0 when first is null or n < first then cap
  else least(cap, max(case when n = first then greatest(budget - before, 0) end) over ({by}) * w // greatest(max(case when n = first then w_left end) over ({by}), 1)) end as budget
  from {level}_open)"""


def mixing_sql(weights: dict[str, dict[str, int]], percent: int = 60, epochs: int = 2) -> str:
    """The registered query with other weights, for DuckDB."""
    open_way = " and ".join(f"{_case(level, weights)} > 0" for level in ("domain", "lang", "source"))
    return f"""
with d as (select doc_id, coalesce(case when regexp_extract(source, '([0-9]{{1,9}})$', 1) <> ''
    then 'd' || (cast(regexp_extract(source, '([0-9]{{1,9}})$', 1) as bigint) % 4) else 'none' end, 'none') as domain,
  coalesce(lang, 'none') as lang, coalesce(source, 'none') as source, text,
  cast(ceil(coalesce(length(text), 0) / 4) as bigint) as n_tokens from documents),
leaves as (select *, case when {open_way} then {epochs} * tokens else 0 end as cap from (select domain, lang, source, sum(n_tokens)::hugeint as tokens from d group by all)),
root as (select coalesce(sum(tokens), 0) * {percent} // 100 as budget from leaves),
{_level_sql("domain", ["domain"], [], "root", weights)},
domain_budget as (select domain, budget from domain_fill),
{_level_sql("lang", ["domain", "lang"], ["domain"], "domain_budget", weights)},
lang_budget as (select domain, lang, budget from lang_fill),
{_level_sql("source", ["domain", "lang", "source"], ["domain", "lang"], "lang_budget", weights)},
plan as (select domain, lang, source, case when not ({open_way}) then 0 when tokens > 0 then budget // tokens else {epochs} end as whole,
  case when tokens > 0 then budget % tokens else 0 end as part from source_fill),
keyed as (select d.*, whole, part, sum(n_tokens) over (partition by domain, lang, source
  order by md5('7:' || whole || ':' || coalesce(doc_id::varchar, 'null')) || md5(coalesce(text, '')) range unbounded preceding) as upto
  from d join plan using (domain, lang, source)),
copies as (select doc_id, domain, lang, source, n_tokens, whole + case when part > 0 and upto <= part then 1 else 0 end as n from keyed)
select doc_id, domain, lang, source, e.epoch::bigint as epoch, n_tokens
from copies, lateral (select unnest(range(0, n::bigint)) as epoch) e
"""


OP5_SQL = mixing_sql(WEIGHTS)
