import pytest

from mixspark.session import find_package, local


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    s = local(4, 4, "3g")
    s.sparkContext.setLogLevel("ERROR")
    s.sparkContext.setCheckpointDir(str(tmp_path_factory.mktemp("checkpoints")))
    find_package(s)
    return s


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
