import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

from progagg.session import local_session, ship_package  # noqa: E402


@pytest.fixture(scope="session")
def spark():
    s = ship_package(local_session(4, 4))
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
