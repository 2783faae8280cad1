import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from routed_sketch.session import local_session, ship

    s = local_session("4", 4)
    yield ship(s)
    s.stop()


@pytest.fixture(scope="session")
def sf():
    return SF
