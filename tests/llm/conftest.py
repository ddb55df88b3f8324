import sys
from pathlib import Path

import numpy as np
import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent))

from fixtures_llm import DOC, ODD, prose  # noqa: E402


@pytest.fixture(scope="session")
def corpus():
    """40 texts, near and exact copies, one very long text, and odd rows; (rows, texts by id)."""
    rng = np.random.default_rng(11)
    texts = {i: prose(rng, int(rng.integers(20, 200))) for i in range(40)}
    texts[40] = texts[3]
    texts[41] = texts[3]
    words = texts[5].split()
    words[7] = "changed"
    texts[42] = " ".join(words)
    texts[43] = prose(rng, 30_000)
    shared = prose(rng, 80)
    texts[44] = prose(rng, 60) + " " + shared + " " + prose(rng, 30)
    texts[45] = shared.upper() + " " + prose(rng, 90)
    lang = ["en", "de", "fr", "es"]
    rows = [(i, t, lang[i % 4], f"src{i % 6}", len(t)) for i, t in texts.items()] + ODD
    return rows, texts


@pytest.fixture(scope="session")
def docs(spark, corpus):
    return spark.createDataFrame(corpus[0], DOC)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], DOC)
