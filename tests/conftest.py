from __future__ import annotations

import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))


@pytest.fixture(scope="session")
def spark():
    from ecoroute.session import local_session

    return local_session("4", 4)


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"
