"""Domain rules: gaps that a rule settles are labelled by it and kept out of the windows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gapline.operators.slices import PLACES, running_sum


@dataclass(frozen=True)
class Rule:
    """A predicate over the gap's columns (and the dims' columns, joined on ``on``) that forces a label."""

    when: Column
    label: str = "S"
    dims: DataFrame | None = None
    on: str = "sensor"


def apply_rules(gaps: DataFrame, rules: list[Rule], labeller: Callable[[DataFrame], DataFrame], slice_places: int = PLACES) -> DataFrame:
    """sensor, pos, kpos, gap, forced, label. kpos numbers the gaps that are kept; windows run over it.

    A sensor is numbered by slices of ``slice_places`` places.
    """
    seen = gaps
    for r in rules:
        if r.dims is not None:
            seen = seen.join(r.dims, r.on, "left")
    settled = F.coalesce(*(F.when(r.when, r.label) for r in rules))
    seen = seen.select("sensor", "pos", "gap", settled.alias("settled"))
    free = seen.where("settled is null").select("sensor", F.col("pos").alias("at"), "gap")
    kept = running_sum(free, F.lit(1), "pos", ["at"], F.expr(f"at div {slice_places}"))
    labelled = labeller(kept).select("sensor", "pos", "label")
    inner = kept.join(labelled, ["sensor", "pos"]).select("sensor", F.col("at").alias("pos"), F.col("pos").alias("kpos"), "gap", F.lit(False).alias("forced"), "label")
    outer = seen.where("settled is not null").select("sensor", "pos", F.lit(None).cast("bigint").alias("kpos"), "gap", F.lit(True).alias("forced"), F.col("settled").alias("label"))
    return inner.unionByName(outer)
