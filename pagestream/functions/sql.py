"""Functions of the SQL surface: scalar SQL functions, vectorised Python functions, an aggregate and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import DoubleType

from pagestream.functions import urls as U
from pagestream.functions.lcs import lcs, lcs_len
from pagestream.session import prepare
from pagestream.sources.tables import register as register_tables

SCALAR = {
    "block_norm": ("text STRING", "STRING", "lower(regexp_replace(text, '[^\\\\p{L}]', ''))"),
    "block_hash": ("text STRING", "STRING", "md5(lower(regexp_replace(text, '[^\\\\p{L}]', '')))"),
}


def _literal(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def page_key_sql(rules: tuple[U.Rule, ...] = ()) -> str:
    """SQL of the page key of `url` and `title` under a rule list, first applicable rule, as `functions.urls.page_key` has it."""
    plain = "regexp_replace(url, '#.*$', '')"
    same = "replace(replace(replace(url_encode(coalesce(try_url_decode({0}), {0})), '+', '%20'), '%7E', '~'), '*', '%2A')"
    name = same.format("if(instr(p, '=') > 0, substring(p, 1, instr(p, '=') - 1), p)")
    value = same.format("if(instr(p, '=') > 0, substring(p, instr(p, '=') + 1), '')")
    own = f"array(named_struct('k', '{U.TITLE_PARAM}', 'v', md5(coalesce(title, ''))))"
    given = f"transform(filter(split(regexp_extract({plain}, {_literal(chr(92) + '?(.*)$')}, 1), '&'), p -> p <> ''), p -> named_struct('k', {name}, 'v', {value}))"
    keeps = " ".join(f"WHEN {plain} RLIKE {_literal(r.pattern)} THEN x.k IN ({', '.join(map(_literal, r.retain))})" for r in rules)
    kept = f"filter(array_sort(concat({given}, {own})), x -> {f'CASE {keeps} ELSE false END' if rules else 'false'})"
    query = f"array_join(transform({kept}, x -> concat(x.k, '=', x.v)), '&')"
    return f"concat(regexp_replace(url, '[?#].*$', ''), if({query} = '', '', concat('?', {query})))"


@pandas_udf(DoubleType())
def mean_f1(gold: pd.Series, out: pd.Series) -> float:
    """Grouped aggregate: mean F1 of word lists by their longest common subsequence."""
    scores = []
    for a, b in zip(gold, out, strict=True):
        n = lcs_len(a, b)
        total = len(a) + len(b)
        scores.append(2 * n / total if total else 1.0)
    return float(pd.Series(scores).mean()) if scores else 0.0


def register(spark: SparkSession, sf_dir: str | None = None, rules: tuple[U.Rule, ...] = ()) -> None:
    """Make the functions known to SQL, and the given tables as views if a folder is given.

    The scalar functions are SQL themselves, so they fold into the plans that use them. `page_key(url, title)` is
    the library's key under the given rule list.
    """
    from pagestream.operators.blocks import html_blocks

    prepare(spark)
    for name, (args, returns, body) in (SCALAR | {"page_key": ("url STRING, title STRING", "STRING", page_key_sql(rules))}).items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {returns} RETURN {body}")
    spark.udf.register("lcs_len", lcs)
    spark.udf.register("mean_f1", mean_f1)
    spark.udtf.register("html_blocks", html_blocks)
    if sf_dir:
        register_tables(spark, sf_dir)
