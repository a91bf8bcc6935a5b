import pytest

from placegraph.session import local_session, ship


@pytest.fixture(scope="session")
def spark():
    s = ship(local_session(8, "8g"))
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()
