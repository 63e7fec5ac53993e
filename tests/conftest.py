import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from rowsense.common import session

    return session("tests", "4")


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
