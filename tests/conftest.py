import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")
SF01 = "/root/testdata/sf0.01"


@pytest.fixture(scope="session")
def spark():
    from relvec.session import get_session, ship

    s = get_session("tests", os.environ.get("TEST_CORES", "8"))
    ship(s)
    yield s
    s.stop()


@pytest.fixture(scope="session")
def sf():
    return SF


@pytest.fixture(scope="session")
def sf01():
    return SF01
