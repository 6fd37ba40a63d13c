"""SQL names for the signature algebra, and table functions for grams, parsing and terms."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from boolsel.plans.local import LocalCatalogue
from boolsel.plans.parsing import parse
from boolsel.plans.query import parse_query
from boolsel.plans.rewrite import terms

_FUNCTIONS = (
    "sig_union(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS ARRAY<BIGINT> RETURN zip_with(a, b, (x, y) -> least(x, y))",
    "sig_matches(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS INT RETURN size(filter(zip_with(a, b, (x, y) -> x = y), e -> e))",
    "resemblance(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE RETURN size(filter(zip_with(a, b, (x, y) -> x = y), e -> e)) / size(a)",
)


def register(spark: SparkSession, cat: LocalCatalogue | None = None) -> None:
    """Register sig_union, sig_matches, resemblance (inlined by the optimizer), grams, query_terms and,
    over a pruned catalogue, parse_pattern and estimate_selectivity."""
    for f in _FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {f}")

    @udtf(returnType="gram string, len int")
    class Grams:
        def eval(self, text: str, depth: int):
            if text is not None:
                for g in sorted({text[i : i + k] for k in range(1, depth + 1) for i in range(len(text) - k + 1)}):
                    yield g, len(g)

    @udtf(returnType="term_id int, coef int, clause int, gram string")
    class Terms:
        def eval(self, query: str):
            for t, (p, n) in enumerate(sorted(terms(parse_query(query)).items(), key=lambda x: str(sorted(sorted(map(str, c)) for c in x[0])))):
                if not p:
                    yield t, n, None, None
                for c, members in enumerate(sorted(sorted(h.pattern for h in c) for c in p)):
                    for gram in members:
                        yield t, n, c, gram

    spark.udtf.register("grams", Grams)
    spark.udtf.register("query_terms", Terms)
    if cat is None:
        return
    held = spark.sparkContext.broadcast(cat)  # a pruned catalogue: its budget bounds it

    @udtf(returnType="piece_no int, piece string, sign int")
    class Pieces:
        def eval(self, pattern: str):
            if pattern is not None:
                for i, (piece, sign) in enumerate(parse(pattern, held.value.counts)):
                    yield i, piece, sign

    @pandas_udf("double")
    def estimated(queries: pd.Series) -> pd.Series:
        return queries.map(lambda q: None if q is None else held.value.pst(parse_query(q)))

    spark.udtf.register("parse_pattern", Pieces)
    spark.udf.register("estimate_selectivity", estimated)
