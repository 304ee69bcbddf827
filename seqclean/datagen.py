"""Synthetic supply-chain reads, and anomalies injected by running the rules' actions backwards.

All choices are hashes of ids and a seed, so that data are the same however they are partitioned.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .rules.ast import Rule
from .rules.compile import apply_rules

HOUR = 3_600_000_000
START = 1_577_836_800_000_000  # 2020-01-01 UTC
FIVE_YEARS = 5 * 365 * 24 * HOUR


def pick(n: int, *on, seed: int = 0) -> Column:
    """A number from 0 to n - 1 by the first eight hexadecimal digits of an MD5 sum, so that any SQL engine draws the same."""
    text = F.concat_ws("|", F.lit(str(seed)), *[(F.col(c) if isinstance(c, str) else c).cast("string") for c in on])
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(n))


def topology(spark: SparkSession, centres: int = 5, warehouses: int = 25, stores: int = 1000, per_site: int = 100) -> DataFrame:
    """Locations: gln, site, level, parent site; stores hang on warehouses, warehouses on centres."""
    total = centres + warehouses + stores
    site = F.floor(F.col("id") / per_site)
    level = F.when(site < centres, "centre").when(site < centres + warehouses, "warehouse").otherwise("store")
    up = F.when(level == "store", centres + (site - centres - warehouses) % warehouses).when(level == "warehouse", (site - centres) % centres)
    return spark.range(total * per_site).select(F.col("id").alias("gln"), site.alias("site"), level.alias("level"), up.alias("parent_site"))


def normal_reads(spark: SparkSession, pallets: int, seed: int = 1, per_site: int = 100, centres: int = 5, warehouses: int = 25, stores: int = 1000) -> DataFrame:
    """Ten reads at each of three sites for each pallet, one to 36 hours apart, from a start within five years."""
    n = spark.range(pallets).select(F.col("id").alias("epc"), F.explode(F.sequence(F.lit(0), F.lit(29))).alias("step"))
    store = centres + warehouses + pick(stores, "epc", seed=seed)
    house = centres + (store - centres - warehouses) % warehouses
    centre = (house - centres) % centres
    site = F.when(F.col("step") < 10, centre).when(F.col("step") < 20, house).otherwise(store)
    gap = HOUR + pick(35 * 3600, "epc", "step", seed=seed + 1) * 1_000_000
    w = Window.partitionBy("epc").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    start = F.lit(START) + pick(FIVE_YEARS // 1_000_000, "epc", seed=seed + 2) * 1_000_000
    out = n.select("epc", "step", site.alias("site"), gap.alias("gap"), start.alias("start")).withColumn("sk", F.col("start") + F.sum("gap").over(w))
    return out.select(
        (F.col("epc") * 30 + F.col("step")).alias("rid"), "epc", F.timestamp_micros("sk").cast("timestamp_ntz").alias("rtime"),
        (F.col("site") * per_site + pick(per_site, "epc", "step", seed=seed + 3)).alias("biz_loc"),
        F.concat(F.lit("rd"), pick(50, "epc", "step", seed=seed + 4).cast("string")).alias("reader"), pick(100, "epc", "step", seed=seed + 5).cast("int").alias("biz_step"), "sk",
    )


def parent_of_cases(spark: SparkSession, pallets: int, seed: int = 1, least: int = 20, most: int = 80) -> DataFrame:
    n = spark.range(pallets).select(F.col("id").alias("parent_epc"), F.explode(F.sequence(F.lit(0).cast("long"), least - 1 + pick(most - least + 1, "id", seed=seed + 6))).alias("j"))
    return n.select((F.col("parent_epc") * 100 + F.col("j")).alias("child_epc"), "parent_epc")


def case_reads(pallet_reads: DataFrame, parent: DataFrame, seed: int = 1) -> DataFrame:
    """Each case is read with its pallet, by the same reader, within ten minutes."""
    both = pallet_reads.join(parent, F.col("epc") == F.col("parent_epc"))
    late = pick(600, "child_epc", "rid", seed=seed + 7) * 1_000_000
    return both.select((F.col("rid") * 100 + F.col("child_epc") % 100).alias("rid"), F.col("child_epc").alias("epc"), F.timestamp_micros(F.col("sk") + late).cast("timestamp_ntz").alias("rtime"), "biz_loc", "reader", "biz_step", (F.col("sk") + late).alias("sk"))


def dims(spark: SparkSession, products: int = 1000, manufacturers: int = 50, step_count: int = 100, types: int = 10) -> dict[str, DataFrame]:
    p = spark.range(products).select(F.col("id").alias("product"), (F.col("id") % manufacturers).alias("manufacturer"), F.concat(F.lit("product "), F.col("id")).alias("product_name"))
    s = spark.range(step_count).select(F.col("id").cast("int").alias("step"), F.floor(F.col("id") * types / step_count).cast("int").alias("type"))
    return {"products": p, "steps": s}


def locations(places: DataFrame) -> DataFrame:
    """The topology with a name for each location and site."""
    site = F.concat_ws(" ", "level", F.col("site").cast("string"))
    return places.select("gln", F.concat_ws(", ", site, F.concat(F.lit("gate "), F.col("gln").cast("string"))).alias("loc_desc"), site.alias("site_name"), "site", "level", "parent_site")


def tag_info(parent: DataFrame, products: int = 1000, seed: int = 1) -> DataFrame:
    """Product, lot, and dates of manufacture and expiry of each case; a pallet holds one product of one lot."""
    day = pick(365 * 5, "parent_epc", seed=seed + 10).cast("int")
    made = F.date_add(F.lit("2019-01-01").cast("date"), day)
    return parent.select(F.col("child_epc").alias("tag"), pick(products, "parent_epc", seed=seed + 8).alias("product"), pick(10_000, "parent_epc", seed=seed + 9).alias("lot"), made.alias("made_on"), F.date_add(made, 365).alias("expires_on"))


def sizes(pallets: int) -> dict[str, int]:
    """Expected rows by table."""
    return {"pallet_reads": 30 * pallets, "case_reads": 1500 * pallets, "parent": 50 * pallets, "tag_info": 50 * pallets}


def expected_reads(cases: DataFrame, pallets: DataFrame, parent: DataFrame) -> DataFrame:
    """Reads of cases, and for every pallet read the read expected of each case on it, under the id that case read would have."""
    columns = ["rtime", "biz_loc", "reader", "biz_step", "sk"]
    both = pallets.join(parent, F.col("epc") == F.col("parent_epc"))
    copies = both.select((F.col("rid") * 100 + F.col("child_epc") % 100).alias("rid"), F.col("child_epc").alias("epc"), *columns, F.lit(1).alias("is_pallet"))
    return cases.select("rid", "epc", *columns, F.lit(0).alias("is_pallet")).unionByName(copies)


def another_gate(per_site: int = 100) -> Column:
    """Another location of the same site."""
    site = F.floor(F.col("biz_loc") / per_site) * per_site
    return (site + (F.col("biz_loc") - site + 1 + pick(per_site - 1, "rid", seed=31)) % per_site).cast("long")


KINDS = ("duplicate", "reader", "replacing", "cycle", "missing")


def inject(
    reads: DataFrame, percent: int, cross: str = "rd3", instead: object = "signup", at: object = "view", then: object = None, seed: int = 1,
    places: list | Column = ("view", "click", "purchase", "signup", "error"),
) -> DataFrame:
    """Reads with anomalies worth ``percent`` of them, evenly of five kinds; column kind is null for untouched reads.

    duplicate: a second read at the place, minutes later. reader: a stray read minutes before one by the cross reader.
    replacing: a read at ``instead`` is reported ``at``. With ``then``, any read is: it moves ``at`` and minutes later a read comes
    ``then``, which the rule's condition asks for. cycle: two more reads, elsewhere and back. missing: a read is gone
    (kept here as a row of kind missing with gone = true, for the count). New ids lie above all old ones. ``places`` are
    those that strays come from, or a column that gives one of another place.
    """
    fits = {"duplicate": F.lit(True), "reader": F.col("reader") == cross, "replacing": F.col("biz_loc") == instead if then is None else F.lit(True), "cycle": F.lit(True), "missing": F.lit(True)}
    found = reads.agg(F.count("*").alias("rows"), F.max("rid").alias("top"), *[F.sum(F.when(c, 1).otherwise(0)).alias(k) for k, c in fits.items()]).first()
    each, top = max(1, found["rows"] * percent // 100 // len(KINDS)), found["top"] or 0
    kind = F.lit(None).cast("string")
    for n, (k, c) in enumerate(fits.items()):
        share = min(1_000_000, each * 1_000_000 // max(1, found[k] or 0))
        kind = F.coalesce(kind, F.when(c & (pick(1_000_000, "rid", seed=seed + n) < share), k))
    marked = reads.withColumn("kind", kind)
    delta = (F.lit(60) + pick(240, "rid", seed=seed + 11)) * 1_000_000
    if isinstance(places, Column):
        other = places
    else:
        other = F.element_at(F.array_remove(F.array(*map(F.lit, places)), F.col("biz_loc")), (pick(len(places) - 1, "rid", seed=seed + 12) + 1).cast("int"))

    def extra(base: DataFrame, number: int, shift: Column, loc: Column, reader: Column) -> DataFrame:
        return base.select(*[{"rid": (F.lit(top + 1) + F.col("rid") * 5 + number), "sk": F.col("sk") + shift, "rtime": F.timestamp_micros(F.col("sk") + shift).cast("timestamp_ntz"), "biz_loc": loc, "reader": reader}.get(c, F.col(c)).alias(c) for c in base.columns])

    new = extra(marked.where("kind = 'duplicate'"), 0, delta, F.col("biz_loc"), F.lit("rd_dup"))
    new = new.unionByName(extra(marked.where("kind = 'reader'"), 1, -delta, other, F.lit("rd_stray")))
    back = marked.where("kind = 'cycle'")
    new = new.unionByName(extra(back, 2, delta, other, F.lit("rd_cycle"))).unionByName(extra(back, 3, 2 * delta, F.col("biz_loc"), F.lit("rd_cycle")))
    old = marked.withColumn("biz_loc", F.when(F.col("kind") == "replacing", F.lit(at)).otherwise(F.col("biz_loc")))
    old = old.withColumn("injected", F.col("kind").isin("replacing", "missing"))
    out = old.unionByName(new.withColumn("injected", F.lit(True)))
    if then is not None:
        out = out.unionByName(extra(old.where("kind = 'replacing'"), 4, delta, F.lit(then), F.lit("rd_then")).withColumn("injected", F.lit(False)))
    return out.withColumn("gone", F.coalesce(F.col("kind") == "missing", F.lit(False)))


def recovery(cases: DataFrame, expect: Callable[[DataFrame], DataFrame], missing: list[Rule], rules: list[Rule], percent: int, seed: int = 1, **how) -> DataFrame:
    """By kind: case reads injected, and those the rules took out again, restored (replacing) or made up for (missing).

    ``expect`` adds the reads that the pallets lead one to expect; the ``missing`` rules keep those that no case read stands
    beside, then ``rules`` run over what is left. A gone read is made up for if the read expected in its place is in the end there.
    """
    dirty = inject(cases, percent, seed=seed, **how)
    seen = dirty.where("not gone").drop("kind", "injected", "gone")
    kept = apply_rules(expect(seen), missing)
    cleaned = apply_rules(kept, rules).select("rid", F.col("biz_loc").alias("now"), (F.col("is_pallet") == 1).alias("made_up"))
    marked = dirty.where("injected").select("rid", "kind").join(cleaned, "rid", "left")
    yes = lambda c: F.coalesce(c, F.lit(False))
    good = F.when(F.col("kind") == "replacing", yes(F.col("now") == how.get("instead", "signup"))).when(F.col("kind") == "missing", yes(F.col("made_up"))).otherwise(F.col("now").isNull())
    by = marked.groupBy("rid", "kind").agg(F.max(good.cast("int")).alias("good"))
    return by.groupBy("kind").agg(F.count("*").alias("injected"), F.sum("good").alias("recovered"))
