"""Functions for SQL: ``lax_tokens``, ``overlap_share`` and the table function ``expand_variants``."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from laxfield.plans.ask import parse_ask
from laxfield.plans.lattice import VariantLattice


@udtf(returnType="place int, p double, variant string")
class ExpandVariants:
    """Variants of an ask, best first: expand_variants(ask, links as JSON {attr: [[name, p], ...]}, most)."""

    def eval(self, ask: str, links: str, most: int):
        lattice = VariantLattice(parse_ask(ask), {k: [tuple(x) for x in v] for k, v in json.loads(links).items()})
        for place, (node, p) in enumerate(lattice, 1):
            if place > most:
                break
            yield place, p, " AND ".join(f"{x.var}.{x.attr} HAS '{x.term}'" if hasattr(x, "attr") else f"{x.var}.{x.rel} IS {x.other}" for x in lattice.variant(node))


def register(spark: SparkSession) -> None:
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION lax_tokens(s STRING) RETURNS ARRAY<STRING> RETURN filter(split(lower(s), r'[^\p{L}\p{N}]+'), t -> t <> '')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION overlap_share(want ARRAY<STRING>, have ARRAY<STRING>) RETURNS DOUBLE RETURN CASE WHEN size(have) > 0 THEN size(array_intersect(have, want)) / size(array_distinct(have)) END")
    spark.udtf.register("expand_variants", ExpandVariants)
