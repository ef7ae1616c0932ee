"""Rosters of people over clients, derived from orders, customers and nations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from silocard.functions.prng import below, digest, quarter, sql_digest, sql_u32, u32
from silocard.sources.tables import load_table

#: The syllables that names are made of, and the edits of a corrupted record.
SYLLABLES = ("ba", "cor", "den", "fi", "gul", "han", "jo", "kel", "lim", "mar", "nop", "rus", "sti", "tov", "wex", "yal")
EDITS = ("substitute", "delete", "insert", "swap", "blank", "exchange")
#: Clients, share of records that are corrupted, and the people of the experiments' roster.
CLIENTS, CORRUPT_SHARE, EXPERIMENT_PEOPLE = 10, 0.2, 360


def _name(kind: str, key: Column, syllables: int) -> Column:
    hexed = digest(kind, key)
    table = F.array(*[F.lit(s) for s in SYLLABLES])
    return F.concat(*[F.element_at(table, (F.conv(F.substring(hexed, i + 1, 1), 16, 10).cast("int") + 1)) for i in range(syllables)])


def roster(spark: SparkSession, sf_dir: str, people: int | None = None, clients: int = CLIENTS, one_per_client: bool = False) -> DataFrame:
    """client_id, record_id, entity_id, given, surname, gender, postcode, suburb: one row an order, or a person and client; of the first ``people`` customers, or of all."""
    many = max(2 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    if people is not None:
        orders = orders.filter(F.col("o_custkey") < people)
    customers = load_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    if people is None:
        customers = customers.repartition(many, "c_custkey")
    nations = load_table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    key = F.col("c_custkey")
    persons = (  # a person is made once, not once an order
        customers.join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations by definition
        .select(
            "c_custkey",
            _name("given", key, 3).alias("given"),
            _name("surname", key, 2).alias("surname"),
            F.when(u32("gender", key) % 2 == 0, "f").otherwise("m").alias("gender"),
            F.lpad((u32("postcode", key) % 10000).cast("string"), 4, "0").alias("postcode"),
            F.lower("n_name").alias("suburb"),
        )
    )
    rows = orders.join(persons, F.col("o_custkey") == F.col("c_custkey")).select(
        (F.col("o_orderkey") % clients).cast("int").alias("client_id"), F.col("o_orderkey").alias("record_id"), F.col("o_custkey").alias("entity_id"),
        "given", "surname", "gender", "postcode", "suburb",
    )
    if people is None:  # a table of few files, or a broadcast of the orders, would leave the work to few cores
        rows = rows.repartition(many, "record_id")
    if one_per_client:
        first = Window.partitionBy("client_id", "entity_id").orderBy("record_id")
        rows = rows.withColumn("rank", F.row_number().over(first)).filter("rank = 1").drop("rank")
    return rows


def corrupt(df: DataFrame, share: float = CORRUPT_SHARE, seed: str = "corrupt") -> DataFrame:
    """One edit in a ``share`` of the records, chosen by keyed draws; adds ``edit`` (null where nothing changed)."""
    hexed = digest(seed, F.col("record_id"))
    hit = quarter(hexed, 0) < below(share)
    kind = F.element_at(F.array(*[F.lit(e) for e in EDITS]), (quarter(hexed, 1) % len(EDITS) + 1).cast("int"))
    name = F.col("surname")
    at = (quarter(hexed, 2) % F.greatest(F.length(name) - 1, F.lit(1))).cast("int")
    letter = F.char(97 + quarter(hexed, 3) % 26)
    left = F.substring(name, F.lit(1), at)
    edited = (
        F.when(F.col("edit") == "substitute", F.concat(left, letter, F.substring(name, at + 2, F.lit(99))))
        .when(F.col("edit") == "delete", F.concat(left, F.substring(name, at + 2, F.lit(99))))
        .when(F.col("edit") == "insert", F.concat(left, letter, F.substring(name, at + 1, F.lit(99))))
        .when(F.col("edit") == "swap", F.concat(left, F.substring(name, at + 2, F.lit(1)), F.substring(name, at + 1, F.lit(1)), F.substring(name, at + 3, F.lit(99))))
        .when(F.col("edit") == "exchange", F.col("given"))
        .otherwise(name)
    )
    marked = df.withColumn("edit", F.when(hit, kind))
    return marked.select(
        "client_id", "record_id", "entity_id",
        F.when(F.col("edit") == "exchange", name).otherwise(F.col("given")).alias("given"),
        edited.alias("surname"), "gender",
        F.when(F.col("edit") == "blank", "").otherwise(F.col("postcode")).alias("postcode"), "suburb", "edit",
    )


def roster_sql(clients: int = CLIENTS) -> str:
    """The roster's SQL twin."""
    table = "[" + ", ".join(f"'{s}'" for s in SYLLABLES) + "]"

    def name(kind: str, n: int) -> str:
        parts = [f"{table}[('0x' || substr({sql_digest(repr(kind), 'o_custkey')}, {i + 1}, 1))::INT + 1]" for i in range(n)]
        return "concat(" + ", ".join(parts) + ")"

    return f"""SELECT (o_orderkey % {clients})::INT AS client_id, o_orderkey AS record_id, o_custkey AS entity_id,
      {name("given", 3)} AS given, {name("surname", 2)} AS surname,
      CASE WHEN {sql_u32("'gender'", "o_custkey")} % 2 = 0 THEN 'f' ELSE 'm' END AS gender,
      lpad(({sql_u32("'postcode'", "o_custkey")} % 10000)::VARCHAR, 4, '0') AS postcode, lower(n_name) AS suburb
    FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"""
