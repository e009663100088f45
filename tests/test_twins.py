"""Every registered query of the engine beside its SQL twin."""

import pytest
from twin import same

from joinsize.plans.catalogue import ORACLES, QUERIES, flagship


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_twin(spark, duck, name):
    assert same(spark, duck, QUERIES[name], ORACLES[name])


def test_queries_without_sql(spark):
    from twin import SF

    assert QUERIES["heavy_approx_top_k"](spark, SF).count() == 20
    buckets = [r["bucket"] for r in QUERIES["hash_seeded"](spark, SF).collect()]
    assert all(0 <= b < 1 << 53 for b in buckets)


def test_flagship(spark):
    from twin import SF

    row = flagship(spark, SF).collect()[0]
    assert row["join_size"] > 0 and row["estimate"] > 0


def test_the_engine_stands_without_the_other_subpackage():
    import re
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent / "joinsize"
    for path in root.rglob("*.py"):
        if "llm" not in path.relative_to(root).parts:
            assert not re.search(r"^\s*(from|import)\s+\S*llm", path.read_text(), re.M), path
