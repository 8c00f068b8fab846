"""Hashed byte n-grams of texts, made by array operations on whole texts."""

import re
import sys
import unicodedata

import numpy as np

from strandsift.llm.common import U64, mix64



def category_class(*kinds: str) -> str:
    """The inside of a character class: all code points whose Unicode category begins with one of ``kinds``."""
    runs: list[list[int]] = []
    for code in range(sys.maxunicode + 1):
        if unicodedata.category(chr(code))[0] in kinds:
            if runs and runs[-1][1] == code - 1:
                runs[-1][1] = code
            else:
                runs.append([code, code])
    return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in runs)


#: A letter; and what belongs to no word of letters. Marks, such as vowel signs, are parts of words.
LETTER = re.compile(f"[{category_class('L')}]")
BETWEEN = re.compile(f"[^{category_class('L', 'M')}]+")


def gram_hashes(raw: np.ndarray, n: int, buckets: int) -> np.ndarray:
    """Bucket of the n bytes that start at each position; len(raw) - n + 1 of them."""
    m = len(raw) - n + 1
    if m <= 0:
        return np.zeros(0, np.int64)
    code = np.full(m, n, U64)
    for i in range(n):
        code = code * U64(257) + raw[i : i + m]
    return (mix64(code) & U64(buckets - 1)).astype(np.int64)


def lower_words(text: str) -> np.ndarray:
    """UTF-8 bytes of the lower-cased letters and their marks, everything else one space, with a space at both ends."""
    return np.frombuffer((" " + BETWEEN.sub(" ", text.lower()).strip() + " ").encode("utf-8", "surrogatepass"), np.uint8)
