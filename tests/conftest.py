import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

TINY = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from strandex.session import local_session

    s = local_session(8)
    yield s
    s.stop()


@pytest.fixture(scope="session")
def tiny():
    return TINY
