import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))


@pytest.fixture(scope="session")
def spark():
    from linkforge.session import build, cleanup

    s = build("local[4]", 4)
    yield s
    cleanup(s)


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
