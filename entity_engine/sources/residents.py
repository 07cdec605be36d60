"""Synthetic resident records with known truth: one person a customer and some look-alike relatives.

Every draw is an md5 of (seed, customer, person, field), so any partitioning and any engine make the same rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.functions.tokens import h8
from entity_engine.sources.tables import load

DOMAINS = ("voter", "tax", "driver", "bank", "phone")
RELATIONS = ("self", "parent", "child", "spouse", "neighbour")
#: Syllables that names and streets are put together from.
SYLLABLES = "ba be bi bo da de do fa fe ga go ka ke ko la le li lo ma me mi mo na ne ni no pa pe ra re ri ro sa se so ta te ti to va vi zo".split()


def _draw(*parts) -> Column:
    """A long in [0, 2**32) from the text of the parts."""
    return h8(F.concat_ws("/", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]))


def _name(rank: Column, length: int) -> Column:
    """The name of a rank: its digits in base of the syllables."""
    table, n = F.array(*[F.lit(s) for s in SYLLABLES]), len(SYLLABLES)
    pieces, rest = [], rank * 7919 + 17
    for _ in range(length):
        pieces.append(F.get(table, (rest % n).cast("int")))
        rest = F.floor(rest / n)
    return F.initcap(reduce(F.concat, pieces))


def _heavy(draw: Column, values: int) -> Column:
    """A rank in [0, values) with a heavy head: the cube of a uniform draw."""
    u = draw / F.lit(4294967296.0)
    return F.floor(F.pow(u, F.lit(3.0)) * values).cast("long")


def residents(spark: SparkSession, sf_dir: str, seed: int = 42, presence: float = 0.6, relatives: int = 3) -> DataFrame:
    """rid, true_entity, domain, relation and the attributes, some absent, some with a typing error, some names swapped.

    A person has at most one record in each domain. Relatives are other entities: they share surname and
    address (a neighbour the street and city alone).
    """
    people = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey").join(F.broadcast(load(spark, sf_dir, "nation", "n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey"))
    # a customer makes some twelve records and each of them thirty edges, while the table of customers is small enough to be read by one task
    people = people.repartition(4 * spark.sparkContext.defaultParallelism, "c_custkey")
    people = people.select("c_custkey", F.initcap("n_name").alias("city"), F.explode(F.sequence(F.lit(0), F.lit(relatives))).alias("person"))
    person = people.withColumn("true_entity", F.col("c_custkey") * 10 + F.col("person")).withColumn("relation", F.when(F.col("person") == 0, "self").otherwise(F.get(F.array(*[F.lit(r) for r in RELATIONS[1:]]), F.pmod(_draw(seed, F.col("c_custkey"), F.col("person"), "relation"), F.lit(4)).cast("int"))))
    family, own = F.col("c_custkey"), F.col("true_entity")
    away = F.col("relation") == "neighbour"
    person = person.select(
        "true_entity", "relation", "city", "c_custkey", "person",
        _name(_heavy(_draw(seed, own, "first"), 400), 2).alias("first"),
        _name(_heavy(_draw(seed, own, "middle"), 200), 2).alias("middle"),
        _name(F.when(away, _heavy(_draw(seed, own, "last"), 2000)).otherwise(_heavy(_draw(seed, family, "last"), 2000)) + 1000, 3).alias("last"),
        F.when(away, F.pmod(_draw(seed, own, "house"), F.lit(200)) + 1).otherwise(F.pmod(_draw(seed, family, "house"), F.lit(200)) + 1).cast("string").alias("house"),
        F.concat(_name(_heavy(_draw(seed, family, "street"), 800) + 5000, 3), F.lit(" street")).alias("street"),
        F.date_format(F.date_add(F.lit("1940-01-01").cast("date"), F.pmod(_draw(seed, own, "dob"), F.lit(25000)).cast("int")), "yyyy-MM-dd").alias("dob"),
        F.concat(F.lit("555"), F.lpad(F.pmod(_draw(seed, own, "phone"), F.lit(10000000)).cast("string"), 7, "0")).alias("phone"),
    )
    person = person.withColumn("email", F.lower(F.concat_ws(".", "first", "last", F.pmod(_draw(seed, own, "email"), F.lit(1000)).cast("string"))))
    rows = person.select("*", F.posexplode(F.array(*[F.lit(d) for d in DOMAINS])).alias("k", "domain"))
    rows = rows.filter((_draw(seed, own, F.col("domain"), "present") < int(presence * 4294967296)) | ((F.col("person") == 0) & (F.col("k") == 0)))

    def chance(what: str, share: float) -> Column:
        return _draw(seed, own, F.col("domain"), what) < int(share * 4294967296)

    swap = chance("swap", 0.04)
    first, last = F.when(swap, F.col("last")).otherwise(F.col("first")), F.when(swap, F.col("first")).otherwise(F.col("last"))

    def worn(c: Column, what: str) -> Column:
        """A letter doubled in some values, and the value absent in some."""
        at = (F.pmod(_draw(seed, own, F.col("domain"), what, "at"), F.length(c)) + 1).cast("int")
        typo = F.concat(F.substring(c, F.lit(1), at), F.substring(c, at, F.length(c)))
        return F.when(chance(f"{what} dropped", 0.08), F.lit(None)).otherwise(F.when(chance(f"{what} typo", 0.05), typo).otherwise(c))

    return rows.select(
        (own * 5 + F.col("k")).alias("rid"), "true_entity", "domain", first.alias("first"),
        F.when(chance("middle", 0.5), F.col("middle")).alias("middle"), worn(last, "last").alias("last"),
        F.col("house"), worn(F.col("street"), "street").alias("street"), "city",
        *[F.when(~chance(f"{c} dropped", 0.15), F.col(c)).alias(c) for c in ("dob", "phone", "email")], "relation",
    )


#: The attributes that residents are compared by.
RELEVANT = ("first", "middle", "last", "house", "street", "city", "dob", "phone", "email")


def register_source(spark: SparkSession) -> None:
    """``spark.read.format("seeds")``: seed ids in parallel partitions, without driver data."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.rows, self.parts = int(options.get("rows", 1000)), int(options.get("partitions", 4))

        def partitions(self):
            return [InputPartition(i) for i in range(self.parts)]

        def read(self, partition):
            for k in range(partition.value, self.rows, self.parts):
                yield (k, f"seed-{k}")

    class Seeds(DataSource):
        @classmethod
        def name(cls):
            return "seeds"

        def schema(self):
            return "seed bigint, label string"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Seeds)
