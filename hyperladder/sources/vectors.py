"""Vector sets: a table (id long, vec array<double>) each, all by deterministic DataFrame recipes."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperladder.functions.distance import norm
from hyperladder.sources.tables import load


def emb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("vec"))


def emb_mix(spark: SparkSession, sf_dir: str, repeats: int) -> DataFrame:
    """``repeats`` times as many unit vectors: midpoints of each vector with others a fixed number of rows away."""
    base = emb(spark, sf_dir)
    n = base.count()
    left = base.withColumn("r", F.explode(F.sequence(F.lit(0), F.lit(repeats - 1)))).withColumn("other", F.pmod(F.col("id") * (2 * F.col("r") + 1) + F.col("r"), F.lit(n)))
    joined = left.join(base.select(F.col("id").alias("other"), F.col("vec").alias("with")), "other")
    vec = F.zip_with("vec", "with", lambda a, b: a + b)
    return normalized(joined.select((F.col("r") * F.lit(n) + F.col("id")).alias("id"), vec.alias("vec")))


#: Characters that are counted at once; a longer text is counted whole.
_CHARS = 1_000_000


def _hashed_trigrams(d: int):
    """Counts (id, vec) of (31 * 31 c1 + 31 c2 + c3) modulo ``d`` over runs of three characters, from the code points of each text."""

    def kernel(batches):
        for batch in batches:
            total = np.concatenate([[0], np.cumsum(pc.utf8_length(batch.column(1)).to_numpy().astype(np.int64))])
            at = 0
            while at < batch.num_rows:
                end = max(at + 1, int(np.searchsorted(total, total[at] + _CHARS, "right")) - 1)
                c = np.frombuffer("".join(batch.column(1).slice(at, end - at).to_pylist()).encode("utf-32-le"), "<u4").astype(np.int64)
                of = np.repeat(np.arange(end - at), np.diff(total[at : end + 1]))
                inside = of[:-2] == of[2:]
                g = (c[:-2] * 961 + c[1:-1] * 31 + c[2:]) % d
                n = np.bincount((of[:-2] * d + g)[inside], minlength=(end - at) * d).astype(np.float64)
                vec = pa.ListArray.from_arrays(pa.array(np.arange(0, len(n) + 1, d, np.int32)), pa.array(n))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, end - at), vec], ["id", "vec"])
                at = end

    return kernel


def text_hash(df: DataFrame, id_col: str, text_col: str, d: int) -> DataFrame:
    """One vector for each text: how many of its 3-grams fall in each of ``d`` buckets (counted text by text; rows of one id
    add up). Texts of fewer than three characters have no vector."""
    long = df.where(F.length(text_col) >= 3).select(F.col(id_col).cast("long").alias("id"), F.lower(text_col).alias("text"))
    counts = long.mapInArrow(_hashed_trigrams(d), "id long, vec array<double>")
    sums = counts.groupBy("id").agg(*[F.sum(F.get("vec", F.lit(i))).alias(f"g{i}") for i in range(d)])  # flat sums: no row is longer than a vector
    return sums.select("id", F.array(*[F.coalesce(f"g{i}", F.lit(0.0)) for i in range(d)]).alias("vec"))


def doc_hash(spark: SparkSession, sf_dir: str, d: int = 100) -> DataFrame:
    return text_hash(load(spark, sf_dir, "documents"), "doc_id", "text", d)


def page_hash(spark: SparkSession, sf_dir: str, d: int = 100) -> DataFrame:
    pages = load(spark, sf_dir, "pages").select("page_id", F.regexp_replace("html", "<[^>]*>", " ").alias("text"))
    return text_hash(pages, "page_id", "text", d)


def cust_taste(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers by spend in each of the brand and type cells that occur, in order of name."""
    part = load(spark, sf_dir, "part").select("p_partkey", F.concat_ws("|", "p_brand", "p_type").alias("cell"))
    cells = part.select("cell").distinct().withColumn("at", F.row_number().over(Window.orderBy("cell")) - 1)  # 150 cells at most
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    spend = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).join(part.join(F.broadcast(cells), "cell"), lines["l_partkey"] == part["p_partkey"])
    spend = spend.groupBy("o_custkey", "at").agg(F.coalesce(F.sum("l_extendedprice"), F.lit(0.0)).alias("spend"))
    lists = spend.groupBy("o_custkey").agg(F.collect_list(F.struct("at", "spend")).alias("spent"))  # as many as there are cells
    n = cells.agg(F.count(F.lit(1)).alias("n"))
    return lists.crossJoin(F.broadcast(n)).select(F.col("o_custkey").alias("id"), "spent", F.col("n").cast("int")).mapInArrow(_spread, "id long, vec array<double>")


def _spread(batches):
    """(id, vec) of lists of places and values: zero where no place is named."""
    for batch in batches:
        if batch.num_rows:
            spent, vec = batch.column(1), np.zeros((batch.num_rows, batch.column(2)[0].as_py()))
            at, spend = spent.flatten().flatten()
            vec[np.repeat(np.arange(len(vec)), np.diff(spent.offsets.to_numpy())), at.to_numpy()] = spend.to_numpy()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(np.arange(len(vec) + 1, dtype=np.int32) * vec.shape[1]), pa.array(vec.ravel()))], ["id", "vec"])


LINE_COLUMNS = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")


def line_num(spark: SparkSession, sf_dir: str, z: bool = False) -> DataFrame:
    """Five numbers of each line item. The id is a hash of the row and of a running number among equal rows: (order, line) is no key."""
    rows = load(spark, sf_dir, "lineitem")
    days = (F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date"))).cast("double")
    named = rows.select(*[F.col(c).cast("double").alias(c) for c in LINE_COLUMNS], days.alias("days"), F.xxhash64(*rows.columns).alias("h"))
    columns = [*LINE_COLUMNS, "days"]
    if z:
        stats = named.agg(*[F.avg(c).alias(f"m_{c}") for c in columns], *[F.stddev_pop(c).alias(f"s_{c}") for c in columns])
        named = named.crossJoin(F.broadcast(stats)).select("h", *[((F.col(c) - F.col(f"m_{c}")) / F.col(f"s_{c}")).alias(c) for c in columns])
    twin = F.row_number().over(Window.partitionBy("h").orderBy(*columns))  # equal rows: any order numbers them alike
    return named.withColumn("twin", twin).select(F.when(F.col("twin") == 1, F.col("h")).otherwise(F.xxhash64("h", "twin")).alias("id"), F.array(*columns).alias("vec"))


EVENT_TYPES = 5


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user by type (in order of name) and hour of day: 120 counts."""
    events = load(spark, sf_dir, "events").select("user_id", "event_type", F.hour("ts").alias("hour"))
    kinds = events.select("event_type").distinct().withColumn("k", F.row_number().over(Window.orderBy("event_type")) - 1)
    counts = events.join(F.broadcast(kinds), "event_type").groupBy("user_id", (F.col("k") * 24 + F.col("hour")).alias("at")).agg(F.count(F.lit(1)).cast("double").alias("n"))
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("at", "n"))).alias("m"))
    return maps.select(F.col("user_id").alias("id"), F.transform(F.sequence(F.lit(0), F.lit(EVENT_TYPES * 24 - 1)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0.0))).alias("vec"))


def normalized(df: DataFrame) -> DataFrame:
    """Unit length; zero vectors are left as they are."""
    return df.withColumn("_n", norm(F.col("vec"))).withColumn("vec", F.when(F.col("_n") > 0, F.transform("vec", lambda x: x / F.col("_n"))).otherwise(F.col("vec"))).drop("_n")


def validated(df: DataFrame, d: int) -> tuple[DataFrame, DataFrame]:
    """Good rows, and rejects (id, reason): null, wrong_d or nan (infinite numbers too)."""
    odd = F.exists("vec", lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == F.lit(float("inf"))))
    reason = F.when(F.col("vec").isNull() | F.col("id").isNull(), "null").when(F.size("vec") != d, "wrong_d").when(odd, "nan")
    tagged = df.withColumn("reason", reason)
    return tagged.where("reason is null").drop("reason"), tagged.where("reason is not null").select("id", "reason")
