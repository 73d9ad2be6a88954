import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from countgrove.session import make_session

    folder = tmp_path_factory.mktemp("shared")
    return make_session("tests", 8, **{"spark.checkpoint.dir": f"file://{folder}", "spark.sql.shuffle.partitions": "4", "spark.driver.memory": "4g"})


@pytest.fixture(scope="session")
def data():
    return "/root/testdata/sf0.001"
