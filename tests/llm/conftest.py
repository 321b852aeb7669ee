import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent))


@pytest.fixture(scope="session", autouse=True)
def shipped(spark):
    from refaudit.llm.ship import ship

    return ship(spark)
