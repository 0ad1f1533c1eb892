"""Multiset fingerprints against a literal version: paragraph by paragraph, piece by piece, in whole numbers."""

import base64
import hashlib
import math

import duckdb
import pytest

from freqstream.llm import multiset_fingerprint, queries

WORD = (1 << 64) - 1
ODD = 0x9E3779B97F4A7C15


def spread(x):
    x = (x ^ x >> 30) * 0xBF58476D1CE4E5B9 & WORD
    x = (x ^ x >> 27) * 0x94D049BB133111EB & WORD
    return x ^ x >> 31


def literal(text):
    """Exact lanes and sketch lanes of one text."""
    exact, sketch = [0] * 8, [0] * 128
    for paragraph in text.split("\n"):
        digest = hashlib.blake2b(paragraph.encode(), digest_size=64).digest()
        for lane in range(8):
            exact[lane] = (exact[lane] + int.from_bytes(digest[8 * lane : 8 * lane + 8], "little")) & WORD
        for at in range(0, len(paragraph), 8):
            piece = sum(spread(((ord(c) + 1) * ODD + k) & WORD) for k, c in enumerate(paragraph[at : at + 8])) & WORD
            for half in range(2):
                drawn = spread((piece + (half + 1) * ODD) & WORD).to_bytes(8, "little")
                for bit, one in enumerate("".join(f"{b:08b}" for b in drawn)):
                    sketch[64 * half + bit] += 1 if one == "1" else -1
    return exact, sketch


def shown(lanes):
    exact, sketch = lanes
    return b"".join(x.to_bytes(8, "little") for x in exact).hex() + ":" + base64.b64encode(b"".join(x.to_bytes(4, "little", signed=True) for x in sketch)).decode()


def like(a, b):
    if a[0] == b[0]:
        return 1.0
    x, y = a[1], b[1]
    size = math.sqrt(sum(i * i for i in x) * sum(j * j for j in y))
    return min(1.0, max(0.0, sum(i * j for i, j in zip(x, y, strict=True)) / size)) if size else 0.0


def test_query_equals_the_literal_version(spark, sf):
    rows = duckdb.sql(f"SELECT doc_id, coalesce(text, '') FROM '{sf}/documents.parquet' ORDER BY 1 DESC").fetchall()
    got = {r["doc_id"]: r for r in queries.op8_multiset_fingerprint(spark, sf).collect()}
    for (i, text), (_, after) in list(zip(rows, rows[1:] + rows[:1], strict=True))[::7]:
        cut = len(text) // 3
        edited = text[: len(text) - cut] + after[:cut]
        own, changed, following = literal(text), literal(edited), literal(after)
        assert (got[i]["fingerprint"], got[i]["edited_fingerprint"]) == (shown(own), shown(changed))
        assert got[i]["near_edited"] == pytest.approx(like(own, changed)) and got[i]["near_next"] == pytest.approx(like(own, following))


@pytest.mark.parametrize("text", ["", "\n", "a\n\nb", "x" * 17 + "\né日\U0001f469", "\n".join("ab" * i for i in range(12))])
def test_odd_texts(text):
    assert multiset_fingerprint.shown(*multiset_fingerprint.paragraph_sums(["before\n", text, "after"]))[1] == shown(literal(text))
