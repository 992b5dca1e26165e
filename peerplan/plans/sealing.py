"""Sealed messages, attestation in cascade and query approval; a simulation with keys derived from names."""

from __future__ import annotations

import hashlib
import hmac

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.plans.planner import Plan


def _key(dst: Column) -> Column:
    return F.unhex(F.substring(F.sha2(F.concat(F.lit("key|"), dst.cast("string")), 256), 1, 32))


def _nonce(*parts: Column) -> Column:
    return F.unhex(F.substring(F.sha2(F.concat_ws("|", F.lit("nonce"), *[p.cast("string") for p in parts]), 256), 1, 24))


def seal(df: DataFrame, payload: str, src: str, dst: str) -> DataFrame:
    """Replace a payload by one that only ``dst`` can open, bound to the edge it travels on."""
    edge = F.concat_ws(">", src, dst)
    body = F.call_function("aes_encrypt", F.col(payload).cast("binary"), _key(F.col(dst)), F.lit("GCM"), F.lit("DEFAULT"), _nonce(F.col(src), F.col(dst), F.col(payload)), edge.cast("binary"))
    return df.withColumn("sealed", body).drop(payload)


def unseal(df: DataFrame, src: str, dst: str, reader: str, payload: str = "payload") -> DataFrame:
    """Open as ``reader``; null for another's message, or one moved to another edge."""
    edge = F.concat_ws(">", src, dst)
    return df.withColumn(payload, F.call_function("try_aes_decrypt", "sealed", _key(F.col(reader)), F.lit("GCM"), F.lit("DEFAULT"), edge.cast("binary")).cast("string"))


def attest(operators: DataFrame, edges: DataFrame, levels: int = 4) -> DataFrame:
    """(op_id, level, evidence): each operator's code digest hashed with its inputs' evidence, level by level.

    Where ``operators`` has a column ``peer_id``, the digest binds the code to the peer that runs it.
    """
    held = [F.col("peer_id").cast("string")] if "peer_id" in operators.columns else []
    code = operators.withColumn("code", F.sha2(F.concat_ws("|", F.lit("code"), "role", "op_id", *held), 256))
    level = F.when(F.col("role") == "collector", 0).when(F.col("role") == "worker", 1).when(F.col("role") == "combiner", 2).otherwise(3)
    code = code.withColumn("level", level)
    done = code.filter("level = 0").select("op_id", "level", F.sha2("code", 256).alias("evidence"))
    out = done
    for k in range(1, levels):
        inputs = edges.join(done.select(F.col("op_id").alias("src"), "evidence"), "src").groupBy(F.col("dst").alias("op_id")).agg(F.concat_ws(",", F.sort_array(F.collect_list("evidence"))).alias("inputs"))
        done = code.filter(F.col("level") == k).join(inputs, "op_id").select("op_id", "level", F.sha2(F.concat_ws("|", "code", "inputs"), 256).alias("evidence"))
        out = out.unionByName(done)
    return out


def verify_attestation(operators: DataFrame, edges: DataFrame, evidence: DataFrame) -> DataFrame:
    """The operators whose evidence isn't what the plan gives."""
    want = attest(operators, edges).select("op_id", F.col("evidence").alias("want"))
    return want.join(evidence.select("op_id", "evidence"), "op_id", "full").filter(~F.col("want").eqNullSafe(F.col("evidence")))


def approve(query: str, regulator_key: str) -> str:
    return hmac.new(regulator_key.encode(), query.encode(), hashlib.sha256).hexdigest()


def require_approved(query: str, signature: str, regulator_key: str) -> str:
    """The query's digest to assign by; refuses what the regulator hasn't signed."""
    if not hmac.compare_digest(signature, approve(query, regulator_key)):
        raise PermissionError("the query isn't approved")
    return hashlib.sha256(f"{query}|{signature}".encode()).hexdigest()


def attest_plan(spark, plan: Plan, held: DataFrame | None = None) -> DataFrame:
    """``held`` is (op_id, peer_id)."""
    operators = plan.operators_df(spark)
    return attest(operators if held is None else operators.join(F.broadcast(held), "op_id"), plan.edges_df(spark))
