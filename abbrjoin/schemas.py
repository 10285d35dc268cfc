"""Declared frames and their checks. A check looks at names and types of the analysed plan and runs no job."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame

STRINGS = {"str_id": "bigint", "norm": "string", "toks": "array<string>", "uniq": "array<string>", "n_tok": "int", "n_uniq": "int"}
RULES = {"rule_id": "bigint", "abbr": "string", "full": "string", "abbr_len": "int", "full_len": "int", "source": "string", "support": "bigint"}
DIRECTED = {"app": "string", "rw": "array<string>", "aside": "int", "rside": "int", "rule_id": "bigint"}
OCCURRENCES = "array<struct<start:int,end:int,rule_id:bigint,rw:array<string>>>"
SIGNATURES = {"str_id": "bigint", "tok": "string", "kind": "string", "tmax_num": "int", "tmax_den": "int", "lmin": "int", "lmax": "int"}
CANDIDATES = {"derive_id": "bigint", "plain_id": "bigint"}
PAIRS = {"id1": "bigint", "id2": "bigint", "inter": "int", "uni": "int", "sim": "double", "direction": "string"}


def require(df: DataFrame, schema: dict[str, str], what: str) -> DataFrame:
    """df, if it has the columns of the schema; else a ValueError that names what is missing."""
    have = dict(df.dtypes)
    wrong = [f"{c} {t}" for c, t in schema.items() if have.get(c) != t]
    if wrong:
        raise ValueError(f"{what}: needs {', '.join(wrong)}; has {df.dtypes}")
    return df


def ratio(theta: str | int | Fraction | float) -> Fraction:
    """An exact threshold: '0.7', Decimal, Fraction or int as they are, a float by its shortest decimal form."""
    value = theta if isinstance(theta, Fraction) else Fraction(str(theta))
    if not 0 < value <= 1:
        raise ValueError("the threshold must be over 0 and at most 1")
    return value
