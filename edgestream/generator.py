"""Generated graph streams: topology, fan-out and centrality as parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def stream(spark: SparkSession, graphs: int, vertices: int = 16, fan_out: int = 3, topology: str = "random", per_batch: int = 6000, exponent: float = 0.0, seed: int = 1) -> DataFrame:
    """``batch_id, tx_id, src, dst`` from hashes of the row, so any part can be made again alike.

    A graph takes ``fan_out`` edges of the model: ``ring`` and ``star`` have one per vertex,
    ``random`` any pair, ``scale_free`` pairs whose first vertex is drawn with a power law.
    A ``clique`` graph holds all pairs of ``fan_out`` vertices drawn for it. ``exponent`` above 0 draws low vertices more often (centrality).
    """
    unit = lambda salt: (F.pmod(F.xxhash64("tx_id", "k", F.lit(seed), F.lit(salt)), F.lit(1 << 40)) / F.lit(float(1 << 40)))
    skew = 1.0 + exponent if topology != "scale_free" else 2.0 + exponent
    pick = lambda salt, p: F.floor(F.pow(unit(salt), F.lit(p)) * vertices).cast("long")
    a = pick(1, skew)
    if topology == "ring":
        b = F.pmod(a + 1, F.lit(vertices))
    elif topology == "star":
        b = F.lit(0).cast("long")
    else:
        b = pick(2, 1.0 + exponent)
    rows = spark.range(graphs).withColumnRenamed("id", "tx_id").withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(fan_out))))
    if topology == "clique":
        drawn = rows.select("tx_id", "k", a.alias("v"))
        drawn = drawn.groupBy("tx_id").agg(F.array_sort(F.collect_set("v")).alias("vs"))
        rows = drawn.select("tx_id", F.explode("vs").alias("a"), "vs").select("tx_id", "a", F.explode("vs").alias("b")).where("a < b")
        a, b = F.col("a"), F.col("b")
    name = lambda v: F.concat(F.lit("v"), F.lpad(v.cast("string"), 6, "0"))
    return rows.select(F.expr(f"tx_id div {per_batch}").alias("batch_id"), "tx_id", name(a).alias("src"), name(b).alias("dst"))
