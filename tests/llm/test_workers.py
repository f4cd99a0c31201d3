"""The registered queries where Python workers can't import the package, as on a cluster that has no copy of it."""

from spectralayout.llm.queries import QUERIES
from tests.test_workers import run_elsewhere


def test_queries_without_the_package(small, tmp_path):
    run_elsewhere(tmp_path, small, "from spectralayout.llm.queries import QUERIES", sorted(QUERIES))
