import os
import sys
from pathlib import Path

import pytest

REPO = str(Path(__file__).resolve().parent.parent)
sys.path.insert(0, REPO)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [REPO, os.environ.get("PYTHONPATH")]))

DATA = Path(os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001"))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from nnfactor.session import LEDGER, local_session

    folder = lambda name: str(tmp_path_factory.mktemp(name))
    session = local_session(4, 4, LEDGER | {"spark.eventLog.dir": f"file://{folder('events')}", "spark.sql.warehouse.dir": folder("warehouse")})
    yield session
    session.stop()


@pytest.fixture(scope="session")
def sf() -> str:
    if not DATA.exists():
        pytest.skip("no test tables")
    return str(DATA)
