import pytest

from rulemill.session import local_session


@pytest.fixture(scope="session")
def spark():
    session = local_session(4, memory="6g")
    session.sparkContext.setLogLevel("ERROR")
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
