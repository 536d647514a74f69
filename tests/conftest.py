import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark():
    from simreuse.session import local_session

    s = local_session(4, 4)
    s.sparkContext.setLogLevel("ERROR")
    return s
