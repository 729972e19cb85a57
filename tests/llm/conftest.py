from __future__ import annotations

import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).parent))

#: Columns that operators use for themselves.
CLASHING = ("_words", "n_words", "kept", "row", "name", "sid", "n", "_whole", "score", "label", "_size")


@pytest.fixture(scope="session")
def table(spark):
    """Documents from (doc_id, text) or (doc_id, text, source), with extra columns whose names clash."""
    def make(rows, clash=True):
        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "s", len(r[1] or "")) + (tuple(f"x{i}" for i in range(len(CLASHING))) if clash else ()) for r in rows]
        schema = "doc_id long, text string, lang string, source string, n_chars long" + "".join(f", `{c}` string" for c in CLASHING if clash)
        return spark.createDataFrame(full, schema)

    return make
