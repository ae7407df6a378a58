"""Intermediate results that queries of one application share."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession

from tracerules.operators import mining
from tracerules.operators.encode import Encoded, encode
from tracerules.operators.held import held, release
from tracerules.operators.prune import prune
from tracerules.operators.rules import generate_rules
from tracerules.spec import DEFAULT, Config, Trace


class Mined:
    """Jobs, transactions, itemsets and rules of a trace over one folder of tables; each is made when first asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str, trace: Trace, config: Config = DEFAULT) -> None:
        self.spark, self.sf_dir, self.trace, self.config = spark, sf_dir, trace, config

    @cached_property
    def jobs(self) -> DataFrame:
        return held(self.trace.jobs(self.spark, self.sf_dir))

    @cached_property
    def enc(self) -> Encoded:
        enc = encode(self.jobs, self.trace, self.config)
        enc.tx = held(enc.tx)
        return enc

    @cached_property
    def itemsets(self) -> DataFrame:
        return held(mining.named(mining.mine(self.enc, self.config), self.enc.names))

    def rules(self, keyword: str) -> DataFrame:
        """Empty where the keyword is not in the mining database (dropped, rare or absent)."""
        return generate_rules(self.itemsets, self.enc.n, self.config, keyword)

    def kept(self, keyword: str, **how) -> DataFrame:
        return prune(self.rules(keyword), self.config, **how)


_MADE: dict[tuple, Mined] = {}


def mined(spark: SparkSession, sf_dir: str, trace: Trace, config: Config = DEFAULT) -> Mined:
    key = (spark.sparkContext.applicationId, sf_dir, trace.name, trace.features, config)
    if key not in _MADE:
        _MADE[key] = Mined(spark, sf_dir, trace, config)
    return _MADE[key]


def forget() -> None:
    """Drop everything shared and all that operators persisted, so that a timing starts from the tables."""
    _MADE.clear()
    release()
