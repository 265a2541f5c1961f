import os
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent
sys.path.insert(0, str(ROOT))
sys.path.insert(0, str(ROOT / "tests"))
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, (str(ROOT), os.environ.get("PYTHONPATH", ""))))

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from blockbudget.session import local_session

    # four Python workers, whose tables and memos add up, and a heap of 4 GB: meant to keep the whole run under 16 GiB
    cpus = min(4, int(os.environ.get("SPARK_GRAFT_CPUS", os.cpu_count() or 4)))
    session = local_session(cpus, 8, **{"spark.driver.memory": "4g", "spark.ui.showConsoleProgress": "false", "spark.checkpoint.dir": str(tmp_path_factory.mktemp("shared"))})
    yield session
    session.stop()


@pytest.fixture(scope="session")
def small():
    return SMALL
