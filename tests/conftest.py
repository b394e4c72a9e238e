import pytest

from flowengine.session import build_session


@pytest.fixture(scope="session")
def spark():
    return build_session("tests", "local[4]", spark__sql__shuffle__partitions="4", spark__default__parallelism="4")
