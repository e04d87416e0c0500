"""SQL surface: temporary functions, and a table function that extracts with a model."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .tokens import NUMBER, NUMERIC


def register(spark: SparkSession) -> None:
    """norm_token, fold_token, token_shape and f1 for the session's SQL."""
    made = {
        "norm_token(tok STRING) RETURNS STRING": "lower(tok)",
        "fold_token(tok STRING) RETURNS STRING": f"CASE WHEN tok RLIKE r'{NUMERIC}' THEN '{NUMBER}' ELSE lower(tok) END",
        "token_shape(tok STRING) RETURNS STRING": r"regexp_replace(regexp_replace(regexp_replace(tok, r'\p{Lu}', 'A'), r'\p{Ll}', 'a'), r'\p{N}', '0')",
        "f1(p DOUBLE, r DOUBLE) RETURNS DOUBLE": "CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0D END",
    }
    for head, body in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")


def register_extractor(spark: SparkSession, model: dict, lengths: dict[str, dict[int, float]], name: str = "extract_entities") -> None:
    """A table function of a token array: (field, start, len, conf) of every candidate span."""
    from ..operators.boosting import TokenSpace
    from ..operators.extractor import boundaries, spans_in
    from ..shipping import ship

    ship(spark)

    class Extract:
        def eval(self, toks: list):
            space = TokenSpace([list(toks or [])])
            for field, lists in model.items():
                for r in spans_in(space, boundaries(space, lists, True), lengths.get(field, {})).itertuples():
                    yield field, int(r.gap), int(r.len), float(r.conf)

    spark.udtf.register(name, F.udtf(Extract, returnType="field string, start int, len int, conf double"))
