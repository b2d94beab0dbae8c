import pytest

from phraselens.shared import session


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    made = session("local[4]", 4, "4g")
    made.sparkContext.setLogLevel("ERROR")
    if not made.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        made.sparkContext.setCheckpointDir(str(tmp_path_factory.mktemp("checkpoint")))
    yield made


SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def sf():
    return SF
