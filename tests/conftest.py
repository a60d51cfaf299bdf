import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from tristream.session import local_session

    return local_session(4, 4, "4g")


@pytest.fixture
def sf():
    return SF


@pytest.fixture
def arrivals(spark):
    """Arrivals from a list of (src, dst)."""

    def make(pairs):
        rows = [(i + 1, a, b) for i, (a, b) in enumerate(pairs)]
        return spark.createDataFrame(rows, "t long, src long, dst long")

    return make
