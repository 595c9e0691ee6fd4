"""Iterative sampling: discover on a sample, validate the rest, add what fails, repeat."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jsonshape.config import FULL, DiscoveryConfig
from jsonshape.operators import typebag, validate
from jsonshape.plans import discover as plan


@dataclass
class Round:
    sample_records: int
    sample_types: int
    failures: int
    entities: int


def bucket(id_col, trial: int = 1):  # noqa: ANN001, ANN201
    """0 to 999 from an id: the same in any engine that has md5."""
    return F.conv(F.substring(F.md5(F.concat(id_col.cast("string"), F.lit(f"-{trial}"))), 1, 8), 16, 10).cast("long") % 1000


def discover(bag: DataFrame, sample: DataFrame, cfg: DiscoveryConfig = FULL, max_rounds: int = 10) -> tuple[plan.Discovery, list[Round]]:
    """bag and sample are type bags of the training data and of a sample of it; the sample only grows."""
    rounds: list[Round] = []
    sample = typebag.scratch(sample, "sample")
    for _ in range(max_rounds):
        found = plan.from_bag(sample, cfg)
        failing = bag.join(validate.verdicts(bag, found.schema).where("not admitted").select("type_key"), "type_key", "left_semi")
        failing = typebag.scratch(failing, "failing")
        size = sample.agg(F.sum("n").alias("n"), F.count("*").alias("t")).first()
        missed = failing.agg(F.sum("n")).first()[0] or 0
        rounds.append(Round(size.n or 0, size.t, missed, sum(len(s.entities) for k, s in found.scopes.items() if k == "$")))
        if not missed:
            break
        sample = typebag.scratch(sample.unionByName(failing).groupBy("type_key").agg(F.sum("n").alias("n"), F.first("nodes").alias("nodes")), "sample")
    return found, rounds
