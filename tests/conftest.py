import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from levelset.session import local_session

    yield local_session("4", partitions=4, memory="4g")


@pytest.fixture(scope="session")
def sf():
    return SF
