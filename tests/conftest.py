import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

TINY, SMALL = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


@pytest.fixture(scope="session")
def spark():
    from natrep.session import local_session, ship_package

    session = local_session(4, "4g", 4)
    ship_package(session)
    yield session
    session.stop()
