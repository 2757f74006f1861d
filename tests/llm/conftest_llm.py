import re

import pytest

SPACE = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = {i: i + 32 for i in range(65, 91)}

BASE = [
    "The quick brown fox jumps over the lazy dog and runs away from the hounds again today",
    "El perro come la comida de su casa y luego duerme en la cama grande toda la noche fría",
    "Der Hund läuft schnell über die Straße und sucht seinen Ball im großen Garten am Abend",
]


def odd_texts():
    """Texts that any operator must take: null, empty, blank, one word, ties, odd characters, very long."""
    return [
        None, "", " \n\t ", "word", "WORD", "...", "a\x00b", "tab\tand\x0bline\x0cfeed\r\n", "日本語 テキスト 😀", "﻿BOM é É ß", "  two  spaces  ", "one\n\n\nfour",
        *[t for t in BASE for _ in range(3)], *[f"{t} {k}" for k, t in enumerate(BASE)], *[t.upper() for t in BASE],
        " ".join(f"w{k % 997}" for k in range(20_000)), "x" * 50_000, "same " * 5_000, "\n".join(["repeated line"] * 40 + ["own line 7"]),
        "Released under the MIT License. See the Apache license, or the GNU General  Public\nLicense mit license",
    ]


@pytest.fixture(scope="session")
def odd(spark):
    """The odd texts with clashing extra columns, a null id and repeated rows."""
    rows = [(k, t, ["en", "es", None, "de"][k % 4], ["a", "b", None][k % 3], -1, 0.5) for k, t in enumerate(odd_texts())]
    rows += [rows[13], rows[13], (None, "no id here", "en", "a", -1, 0.5), (None, None, None, None, -1, 0.5)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, fp long, score double")


@pytest.fixture(scope="session")
def empty(odd):
    return odd.limit(0)
