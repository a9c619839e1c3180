"""Every registered query of the library with SQL equals it; a subset of those without gives rows."""

import oracle
import pytest

from segmdl import catalog

#: Compared by hand and by `python tests/oracle.py`: minutes each.
SLOW = {"w_phase1_docs"}


@pytest.mark.parametrize("name", sorted(set(catalog.SQL) - SLOW))
def test_equals_sql(spark, duck, sf, name):
    assert oracle.compare(catalog.QUERIES[name](spark, sf), duck, catalog.SQL[name]) is None


@pytest.mark.parametrize("name", ["refine_trace", "w_run_times"])
def test_gives_rows(spark, tiny, name):
    assert catalog.QUERIES[name](spark, tiny).count() > 0


def test_no_query_reads_a_part_of_its_table():
    import inspect
    import re

    from segmdl.catalog import core, corpus_defs, relational, streams, workloads

    text = "".join(inspect.getsource(m) for m in (core, corpus_defs, relational, streams, workloads))
    assert not re.search(r"(where\(\"|WHERE )[^\"]*(_id|key) (<|%) ?\d", text)
