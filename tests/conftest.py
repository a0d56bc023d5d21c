import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from cube_explorer.spark import session

    own = session("tests", "8", 8)
    yield own
    own.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
