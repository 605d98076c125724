"""Which value made submissions fail: its own submissions all failed, and a plan that differs only there succeeded."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def blame(submissions: DataFrame, ok: str = "ok") -> DataFrame:
    """(form_id, idx, value, tries, fails, suspect) of submissions(form_id, picks, ok)."""
    p = submissions.select("form_id", F.col(ok).alias("ok"), "picks", F.posexplode("picks").alias("k", "p"))
    rest = F.array_join(F.transform(F.filter("picks", lambda q: q["idx"] != F.col("p.idx")), lambda q: F.concat_ws("=", q["idx"].cast("string"), q["value"])), "&")
    p = p.select("form_id", F.col("p.idx").alias("idx"), F.col("p.value").alias("value"), "ok", F.md5(rest).alias("rest"))
    per = p.groupBy("form_id", "idx", "value").agg(F.count(F.lit(1)).alias("tries"), F.count_if(~F.col("ok")).alias("fails"))
    good = p.filter("ok").groupBy("form_id", "idx", "rest").agg(F.min("value").alias("v1"), F.max("value").alias("v2"))
    sib = p.filter("not ok").join(good, ["form_id", "idx", "rest"]).filter("v1 <> value or v2 <> value").select("form_id", "idx", "value").distinct().withColumn("sibling", F.lit(True))
    out = per.join(sib, ["form_id", "idx", "value"], "left")
    return out.select("form_id", "idx", "value", "tries", "fails", ((F.col("tries") == F.col("fails")) & F.coalesce("sibling", F.lit(False))).alias("suspect"))


def decayed(values: DataFrame, blamed: DataFrame, decay: float = 0.5) -> DataFrame:
    """Grades lowered by the failure rate of their value: w * (1 - decay * fails / tries)."""
    rate = blamed.groupBy(F.col("value").alias("value_norm")).agg((F.sum("fails") / F.sum("tries")).alias("rate"))
    return values.join(rate, "value_norm", "left").withColumn("weight", F.col("weight") * (1 - decay * F.coalesce("rate", F.lit(0.0)))).drop("rate")
