import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))


@pytest.fixture(scope="session")
def spark():
    from oblink.session import local, ship

    session = local(cores=4, partitions=4)
    ship(session)
    yield session
    session.stop()
