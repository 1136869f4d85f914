import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))


@pytest.fixture(scope="session")
def spark():
    from tests.session import session

    return session()


@pytest.fixture(scope="session")
def sf_dir():
    return "/root/testdata/sf0.001"
