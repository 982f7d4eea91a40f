import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent
sys.path.insert(0, str(ROOT))


@pytest.fixture(scope="session")
def spark():
    from keyless.session import local

    session = local(cpus=8, memory="6g", partitions=4)
    session.sparkContext.setLogLevel("ERROR")
    yield session


SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def sf():
    return SMALL
