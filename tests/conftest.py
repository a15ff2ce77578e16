import os
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
os.environ["PYTHONPATH"] = f"{Path(__file__).resolve().parents[1]}:{os.environ.get('PYTHONPATH', '')}"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from ngraph.session import session

    folder = tmp_path_factory.mktemp("shared")
    return session("local[4]", 4, **{"spark.checkpoint.dir": f"file://{folder}", "spark.driver.memory": "4g", "spark.ui.showConsoleProgress": "false"})


@pytest.fixture(scope="session")
def data():
    return "/root/testdata/sf0.001"
