"""Queries whose Spark plan has to read columns of a given table."""

import pytest

from lakecatalog.plans import registry

READS = {"access_snippets": ["n_name", "r_name"], "capacity_days": ["o_orderdate"], "comment_phrases": ["conv_id", "text"], "crawl_files": ["doc_id", "html", "l_shipdate"], "schema_diff": ["o_totalprice", "l_shipdate"], }


@pytest.mark.parametrize("name", READS)
def test_reads_a_given_table(name, spark, sf):
    plan = registry.registered()[name].run(spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert all(f"{c}#" in plan for c in READS[name]) and "parquet" in plan


def test_level_vectors_come_from_the_pages(spark, sf, tmp_path):
    from lakecatalog.sources.tables import read

    read(spark, sf, "pages").limit(0).write.parquet(str(tmp_path / "pages.parquet"))
    assert registry.registered()["lattice_lub"].run(spark, str(tmp_path)).count() == 0
    assert registry.registered()["lattice_lub"].run(spark, sf).count() == 64 * 64
