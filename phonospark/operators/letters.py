"""Forms as numbers of six bits a letter."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ..functions import latin as la

CODE = np.zeros(0x110000, np.uint8)
CODE[[ord(c) for c in la.LETTERS]] = np.arange(1, len(la.LETTERS) + 1)
POINT = np.array([0] + [ord(c) for c in la.LETTERS], np.uint32)
VOWEL = np.array([False] + [c in la.VOWELS for c in la.LETTERS])
#: Numbers of the marks; above every form.
START, END = (1 << 61), (1 << 61) + 1


def pack(forms: pa.Array) -> np.ndarray:
    """Numbers of forms and marks; -1 for what is neither (too long, or other characters)."""
    forms = forms.cast(pa.string())
    width = la.LONGEST
    text = np.array(pc.utf8_slice_codeunits(forms, 0, width + 1).to_pylist(), dtype=f"<U{width + 1}") if len(forms) else np.zeros(0, f"<U{width + 1}")
    points = text.view(np.uint32).reshape(len(text), width + 1)
    codes = CODE[points].astype(np.int64)
    out = np.zeros(len(text), np.int64)
    for k in range(width):
        out = np.where(codes[:, k] > 0, (out << 6) | codes[:, k], out)
    out[((codes == 0) & (points > 0)).any(axis=1) | (points[:, width] > 0)] = -1
    out[text == la.START], out[text == la.END] = START, END
    return out


def unpack(keys: np.ndarray) -> pa.Array:
    width = la.LONGEST
    points = np.zeros((len(keys), width), np.uint32)
    rest = np.where(keys >= START, 0, keys)
    size = np.zeros(len(keys), np.int64)
    for k in range(width):
        size += (rest >> (6 * k)) > 0
    for k in range(width):
        shift = np.maximum(6 * (size - 1 - k), 0)
        points[:, k] = np.where(k < size, POINT[(rest >> shift) & 63], 0)
    text = points.view(f"<U{width}").reshape(len(keys)).astype(object)
    text[keys == START], text[keys == END] = la.START, la.END
    return pa.array(text, pa.string())
