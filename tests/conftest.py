import pytest

from kcds.session import build_session


@pytest.fixture(scope="session")
def spark():
    session = build_session(4, 4)
    session.sparkContext.setLogLevel("ERROR")
    yield session


TOY15 = "1-2 1-4 1-9 2-3 2-4 2-5 2-9 3-4 3-6 3-10 4-7 4-8 5-6 5-7 6-7 6-8 7-8 7-9 9-10 10-11 10-12 11-12 12-13 12-14 12-15 13-14 13-15 14-15"
FIG2 = "0-1 0-2 0-3 1-2 1-3 2-3 2-4 3-4"
UB1 = "0-1 0-2 0-3 0-4 1-2 1-3 1-4 2-3 2-4 3-4 0-5 1-5"
UB2 = "0-1 0-2 0-3 1-2 1-3 2-3 3-4 3-5 4-5 5-6 5-7 6-7 7-8 7-9 8-9 9-10 9-11 10-11 11-12 11-13 12-13 13-14 13-15 14-15"
TRAP8 = "0-1 0-3 0-6 1-2 1-4 1-5 2-3 2-4 2-5 2-7 3-4 3-5 3-6 5-7 6-7"


def pairs(text: str) -> list[tuple[int, int]]:
    return [tuple(map(int, p.split("-"))) for p in text.split()]


@pytest.fixture
def edges(spark):
    return lambda text: spark.createDataFrame(pairs(text) if isinstance(text, str) else text, "src long, dst long")
