import os
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))
os.environ.setdefault("PYSPARK_PYTHON", sys.executable)
SF = os.environ.get("TEST_SF_DIR", "/root/testdata/sf0.001")


@pytest.fixture(scope="session")
def spark():
    from snapfold.session import local_session

    return local_session(4, 4, **{"spark.driver.memory": "4g"})


@pytest.fixture(scope="session")
def sf():
    return SF
