import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    from treebasin.session import local_session

    session = local_session(8, 8)
    yield session


@pytest.fixture(scope="session")
def sf():
    return SF
