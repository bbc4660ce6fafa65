import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from colocate.session import local_session

    os.environ.setdefault("COLOCATE_PARTITIONS", "4")
    session = local_session(os.environ.get("COLOCATE_CORES", "8"), "tests")
    session.sparkContext.setLogLevel("ERROR")
    return session


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
