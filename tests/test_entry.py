"""The entry module, a sample of its queries, and life without the optional subpackage."""

import subprocess
import sys
from pathlib import Path

import pytest
from conftest import SF

import __spark_entry__ as entry
from fedgraph import catalogue

ROOT = Path(__file__).resolve().parents[1]
SAMPLE = ["op_join_full", "op_join_asof", "op_join_interval", "op_cube", "op_pivot", "op_except_all", "op_window_frame_range", "op_json", "op_containment", "op_map", "op_role_masks", "op_pattern_counts", "check_supplier__4", "sparql_group_having", "sparql_not_exists", "op_stream_tumbling", "op_stream_session", "op_stream_stream_join", "op_sink_roundtrip", "op_udtf", "op_agg_approx", "check_order__4", "worked_example__paper", "replicated_entity__without_recombination", "locality__typed", "locality__untyped", "C4__BL2a_early_limit", "C10__refinement", "bl3_predicates", "sparql_optional_twice", "sparql_optional_unbound_key", "sparql_union_partial", "sparql_values_undef", "sparql_exists_alone"]


@pytest.mark.parametrize("name", SAMPLE)
def test_query(spark, same, name):
    same(catalogue.queries()[name](spark, SF), catalogue.oracle_sql()[name])


@pytest.mark.parametrize("name", ["replicated_entity", "replicated_entity__without_recombination"])
def test_replicated_entities_of_the_given_tables(spark, same, name):
    df = catalogue.queries()[name](spark, SF)
    same(df, catalogue.oracle_sql()[name])
    assert {f.rsplit("/", 1)[-1] for f in df.inputFiles()} == {"customer.parquet", "nation.parquet"}


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_imports_without_the_optional_parts():
    code = "import sys; sys.modules['corpus_pipeline'] = None; sys.modules['fedgraph.llm'] = None; import __spark_entry__ as e; q = e.queries(); assert 'UQ4' in q and not any(n.startswith('op7_') for n in q)"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True, timeout=120)
