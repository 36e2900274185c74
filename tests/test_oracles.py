"""Method queries against their DuckDB oracles on the smallest tables."""

from __future__ import annotations

import duckdb
import pytest

from pagestream import queries, queries_baselines, queries_relational
from pagestream.sources.tables import SCHEMAS

NAMES = "q_reader_cache q_page_key q_dup_funnel q_redirects q_blocks q_branch q_count_at_arrival q_strict q_relaxed_domain q_strict_index q_life_interval q_counts_retained q_prf_bag q_shallow_news q_stopctx q_ngram_nonlex q_entropy_blocks q_interval_join q_asof q_session q_blocks_parsed q_udtf_blocks q_region_removal q_block_confusion q_funnel_workload q_funnel_rules q_funnel_learned_rules q_domain_thresholds_bag q_extreme_domains_bag q_per_domain_curve_bag q_crossover_domain_bag q_tuning_sweep_bag q_retention_effect_bag q_compare_final_bag q_crossover_bag q_compare_view_bag".split()
assert queries_baselines and queries_relational


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in SCHEMAS:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    return con


def plain(v):
    return round(v, 6) + 0.0 if isinstance(v, float) else v


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_oracle(spark, duck, sf_dir, name):
    df = queries.QUERIES[name](spark, sf_dir)
    cur = duck.execute(queries.ORACLES[name])
    columns = [c[0] for c in cur.description]
    assert set(columns) == set(df.columns)
    got = sorted(repr([plain(r[c]) for c in sorted(columns)]) for r in df.collect())
    want = sorted(repr([plain(dict(zip(columns, r, strict=True))[c]) for c in sorted(columns)]) for r in cur.fetchall())
    assert got == want
