"""Mixing sources to target weights: hierarchical budgets over a domain - language - source tree, then seeded epochs.

Budgets flow from the root: at every node the budget goes to the children in proportion to their weights, no child gets
more than its subtree can give (its tokens times the epochs allowed), and what one cannot take goes to its siblings.  As a
node's own cap is the sum over its subtree, a shortage reaches an ancestor's other branches only when all siblings are full.

Each leaf reads seeded epochs: in epoch e its documents stand in the order of md5(seed:e:doc_id).  The budget takes whole
epochs and then a token-prefix of the next one.  The prefix comes from sums over 4,096 stretches of the order; only the
stretch in which the budget ends is ordered row by row, so a leaf with a third of all rows is never sorted in one task.

DataFrame functions only.  Tables that meet by leaf are as small as the tree; Spark broadcasts them by measured size or not
at all.  All arithmetic is on whole numbers.

Cases: NULL text has no tokens; NULL language or source is the leaf value ``(none)``; a value without a weight has weight
1; weight 0 gets nothing.  Rows with equal ids and texts are interchangeable.  An empty table, or no tokens, gives an empty
result.  Columns of ``docs`` are kept whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from readbins import runtime

DOMAIN_WEIGHTS = {"a": 4, "b": 3, "c": 2, "d": 1}
LANG_WEIGHTS = {"en": 5, "de": 2, "fr": 2, "es": 2}
SEED, MAX_EPOCHS = "mix-1", 2
#: The target is this share of the tokens at hand where none is given.
TARGET_PERCENT = 75
LEAF = ["domain", "lang_leaf", "source_leaf"]


def weight_of(column: F.Column, weights: dict[str, int]) -> F.Column:
    out = F.lit(1)
    for value, weight in weights.items():
        out = F.when(column == value, F.lit(int(weight))).otherwise(out)
    return out.cast("long")


def domain_of(source: F.Column) -> F.Column:
    """A stand-in for a catalogue of domains: four of them, by the first digit of md5(source)."""
    digit = F.substring(F.md5(source), 1, 1)
    return F.when(digit < "4", "a").when(digit < "8", "b").when(digit < "c", "c").otherwise("d")


def with_leaf(docs: DataFrame) -> DataFrame:
    """row (all columns), doc_id, leaf columns, n_tokens."""
    lang, source = F.coalesce(F.col("lang"), F.lit("(none)")), F.coalesce(F.col("source"), F.lit("(none)"))
    tokens = F.when(F.col("text").isNull(), 0).otherwise(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+"))).cast("long")
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), "doc_id", domain_of(source).alias("domain"), lang.alias("lang_leaf"), source.alias("source_leaf"), tokens.alias("n_tokens"))


def water_fill(children: DataFrame, parent: list[str], name: str) -> DataFrame:
    """``children`` (parent columns, name, cap, weight, budget of the parent) with their own share in ``given``."""
    first = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    live = children.withColumn("cap", F.when(F.col("weight") > 0, F.col("cap")).otherwise(F.lit(0)).cast("long"))
    live = live.withColumn("ratio", F.when(F.col("weight") > 0, F.col("cap") / F.col("weight")).otherwise(F.lit(-1.0)))
    ordered = first.orderBy("ratio", name)
    wide = "decimal(38,0)"
    live = live.withColumn("before", F.coalesce(F.sum("cap").over(ordered.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast(wide))
    live = live.withColumn("after", F.sum("weight").over(ordered.rowsBetween(0, Window.unboundedFollowing)).cast(wide))
    left = F.col("budget").cast(wide) - F.col("before")
    live = live.withColumn("full", F.col("cap").cast(wide) * F.col("after") <= left * F.col("weight"))
    live = live.withColumn("taken", F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(first), F.lit(0)).cast(wide)).withColumn("open", F.coalesce(F.sum(F.when(~F.col("full"), F.col("weight"))).over(first), F.lit(0)).cast(wide))
    part = F.expr("cast(floor((cast(budget as decimal(38,0)) - taken) * weight div greatest(open, cast(1 as decimal(38,0)))) as long)")
    return live.withColumn("given", F.when(F.col("full"), F.col("cap")).otherwise(F.least(F.col("cap"), part))).drop("ratio", "before", "after", "full", "taken", "open")


def leaf_budgets(leaves: DataFrame, target: int | None = None, max_epochs: int = MAX_EPOCHS, domain_weights: dict | None = None, lang_weights: dict | None = None, source_weights: dict | None = None) -> DataFrame:
    """LEAF, tokens, given for ``leaves`` (LEAF, tokens)."""
    leaves = leaves.withColumn("cap", F.col("tokens") * max_epochs)
    total = leaves.agg(F.coalesce(F.sum("tokens"), F.lit(0)).alias("all"))
    goal = total.select((F.lit(int(target)) if target is not None else F.floor(F.col("all") * TARGET_PERCENT / 100)).cast("long").alias("budget"))
    domains = leaves.groupBy("domain").agg(F.sum("cap").alias("cap")).withColumn("weight", weight_of(F.col("domain"), DOMAIN_WEIGHTS if domain_weights is None else domain_weights))
    top = water_fill(domains.join(goal, F.lit(True)), [], "domain").select("domain", F.col("given").alias("budget"))
    langs = leaves.groupBy("domain", "lang_leaf").agg(F.sum("cap").alias("cap")).withColumn("weight", weight_of(F.col("lang_leaf"), LANG_WEIGHTS if lang_weights is None else lang_weights))
    middle = water_fill(langs.join(top, "domain"), ["domain"], "lang_leaf").select("domain", "lang_leaf", F.col("given").alias("budget"))
    ends = leaves.withColumn("weight", weight_of(F.col("source_leaf"), source_weights or {}))
    return water_fill(ends.join(middle, ["domain", "lang_leaf"]), ["domain", "lang_leaf"], "source_leaf").select(*LEAF, "tokens", "given")


def mix(docs: DataFrame, target: int | None = None, max_epochs: int = MAX_EPOCHS, seed: str = SEED, **weights) -> DataFrame:
    """row, doc_id, LEAF, n_tokens, copies of the selected documents (copies: in how many epochs each is read)."""
    rows = with_leaf(docs)
    leaves = runtime.cut(rows.groupBy(*LEAF).agg(F.sum("n_tokens").alias("tokens")), "leaves")
    plan = leaf_budgets(leaves, target, max_epochs, **weights).filter("tokens > 0 and given > 0")
    plan = runtime.cut(plan.select(*LEAF, F.expr("given div tokens").alias("epochs"), F.expr("given % tokens").alias("rest")), "plan")
    mark = F.md5(F.concat_ws(":", F.lit(seed), F.col("epochs").cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    placed = rows.join(plan, LEAF).withColumn("mark", mark).withColumn("stretch", F.substring("mark", 1, 3))
    sums = placed.groupBy(*LEAF, "stretch").agg(F.sum("n_tokens").alias("tokens"), F.first("rest").alias("rest"))
    along = Window.partitionBy(*LEAF).orderBy("stretch").rowsBetween(Window.unboundedPreceding, 0)
    upto = sums.withColumn("upto", F.sum("tokens").over(along))
    #: the first stretch that does not fit whole, and the tokens before it
    cut = upto.filter("upto > rest").groupBy(*LEAF).agg(F.min(F.struct("stretch", (F.col("upto") - F.col("tokens")).alias("before"))).alias("cut"))
    cut = runtime.cut(plan.join(cut, LEAF, "left").select(*LEAF, "epochs", "rest", "cut"), "cuts")
    placed = rows.join(cut, LEAF).withColumn("mark", mark).withColumn("stretch", F.substring("mark", 1, 3))
    inside = placed.filter(F.col("cut").isNull() | (F.col("stretch") != F.col("cut.stretch")))
    whole = inside.withColumn("copies", F.col("epochs") + F.when(F.col("cut").isNull() | (F.col("stretch") < F.col("cut.stretch")), 1).otherwise(0))
    order = Window.partitionBy(*LEAF).orderBy("mark", "n_tokens").rowsBetween(Window.unboundedPreceding, 0)
    edge = placed.filter(F.col("stretch") == F.col("cut.stretch")).withColumn("upto", F.sum("n_tokens").over(order) + F.col("cut.before"))
    edge = edge.withColumn("copies", F.col("epochs") + F.when(F.col("upto") <= F.col("rest"), 1).otherwise(0))
    names = ["row", "doc_id", *LEAF, "n_tokens", "copies"]
    return whole.select(*names).unionByName(edge.select(*names)).filter("copies > 0")


def mixed_corpus(docs: DataFrame, **options) -> DataFrame:
    """The selected rows of ``docs`` in its own columns, and copies (a column of that name in ``docs`` leaves)."""
    return mix(docs, **options).select(*[F.col(f"row.`{c}`").alias(c) for c in docs.columns if c.lower() != "copies"], "copies")


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = runtime.table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    return mix(docs).select("doc_id", "domain", F.col("lang_leaf").alias("lang"), F.col("source_leaf").alias("source"), "n_tokens", "copies")


OP10_SQL = f"""
with d0 as (select doc_id, coalesce(lang, '(none)') as lang, coalesce(source, '(none)') as source,
    case when text is null then 0 else len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')) end::bigint as n_tokens from documents),
d as (select *, case when substr(md5(source),1,1) < '4' then 'a' when substr(md5(source),1,1) < '8' then 'b' when substr(md5(source),1,1) < 'c' then 'c' else 'd' end as domain from d0),
leaves as (select domain, lang, source, sum(n_tokens)::hugeint as tokens, sum(n_tokens)::hugeint * {MAX_EPOCHS} as cap from d group by all),
goal as (select (sum(tokens) * {TARGET_PERCENT}) // 100 as budget from leaves),
l1 as (select domain, sum(cap)::hugeint as cap, case domain when 'a' then 4 when 'b' then 3 when 'c' then 2 else 1 end::hugeint as weight from leaves group by domain),
l1w as (select l1.*, budget, coalesce(sum(cap) over (o rows between unbounded preceding and 1 preceding), 0) as before, sum(weight) over (o rows between current row and unbounded following) as after
    from l1, goal window o as (order by cap::double / weight::double, domain)),
l1f as (select *, cap * after <= (budget - before) * weight as full_ from l1w),
l1g as (select domain, case when full_ then cap else least(cap, ((budget - coalesce(sum(case when full_ then cap end) over (), 0)) * weight) // greatest(coalesce(sum(case when not full_ then weight end) over (), 0), 1)) end::hugeint as budget from l1f),
l2 as (select domain, lang, sum(cap)::hugeint as cap, case lang when 'en' then 5 when 'de' then 2 when 'fr' then 2 when 'es' then 2 else 1 end::hugeint as weight from leaves group by domain, lang),
l2w as (select l2.*, budget, coalesce(sum(cap) over (o rows between unbounded preceding and 1 preceding), 0) as before, sum(weight) over (o rows between current row and unbounded following) as after
    from l2 join l1g using (domain) window o as (partition by domain order by cap::double / weight::double, lang)),
l2f as (select *, cap * after <= (budget - before) * weight as full_ from l2w),
l2g as (select domain, lang, case when full_ then cap else least(cap, ((budget - coalesce(sum(case when full_ then cap end) over p, 0)) * weight) // greatest(coalesce(sum(case when not full_ then weight end) over p, 0), 1)) end::hugeint as budget
    from l2f window p as (partition by domain)),
l3w as (select leaves.*, 1::hugeint as weight, budget, coalesce(sum(cap) over (o rows between unbounded preceding and 1 preceding), 0) as before, sum(1::hugeint) over (o rows between current row and unbounded following) as after
    from leaves join l2g using (domain, lang) window o as (partition by domain, lang order by cap::double, source)),
l3f as (select *, cap * after <= (budget - before) * weight as full_ from l3w),
l3g as (select domain, lang, source, tokens, case when full_ then cap else least(cap, ((budget - coalesce(sum(case when full_ then cap end) over p, 0)) * weight) // greatest(coalesce(sum(case when not full_ then weight end) over p, 0), 1)) end::hugeint as given
    from l3f window p as (partition by domain, lang)),
plan as (select domain, lang, source, (given // tokens)::bigint as epochs, given % tokens as rest from l3g where tokens > 0 and given > 0),
ord as (select d.*, epochs, rest, sum(n_tokens) over (partition by domain, lang, source order by md5('{SEED}:' || epochs || ':' || coalesce(doc_id::varchar, '')), n_tokens rows between unbounded preceding and current row) as upto
    from d join plan using (domain, lang, source))
select doc_id, domain, lang, source, n_tokens, (epochs + case when upto <= rest then 1 else 0 end)::bigint as copies from ord where epochs + case when upto <= rest then 1 else 0 end > 0
"""
