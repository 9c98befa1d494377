"""Roman spelling of Thai transcriptions, from the public national standard, for the readable examples.

A transcription writes tones as digits, long vowels doubled, `-` between written syllables, `+` between spoken syllables
of one written syllable and a space between words. Only this last stage is built for Thai; patterns, exceptions and
sound rules of the script are not (no text in that script is among the tables).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Transcriptions of public example words and the way each is to be laid out.
EXAMPLES = (
    ("raat2+cha3-thee0-wii0", "word"), ("raat2 thee0-wii0", "text"), ("pha3+nat3 ni3-khom0", "text"), ("pha3+nat3+sa1-ni3-khom0", "word"),
    ("kɛŋ1 haŋ4 mɛw0", "place"), ("kɛŋ1 haŋ4 mɛw0", "person"), ("sam4-?aŋ0", "word"), ("sa1-?aat1", "word"), ("pra1-sop1 khwaam0 sam4-ret1", "text"),
    ("sak1+ka1-waa0", "word"), ("sak1-waa0", "word"), ("rat3+tha1-saat1", "word"), ("saj4", "word"),
)
#: Phonemes whose letters differ.
LETTERS = (("ŋ", "ng"), ("ɛ", "ae"), ("ɔ", "o"), ("ə", "oe"), ("ɨ", "ue"), ("?", ""))


def syllable(pron: Column) -> Column:
    """One spoken syllable without tone and length; final w is o, final j is i; c is ch."""
    s = F.regexp_replace(pron, "[0-4]", "")
    for v in "aeiouɛɔəɨ":
        s = F.replace(s, F.lit(v + v), F.lit(v))
    s = F.regexp_replace(F.regexp_replace(F.regexp_replace(s, "w$", "o"), "j$", "i"), "c(?!h)", "ch")
    for a, b in LETTERS:
        s = F.replace(s, F.lit(a), F.lit(b))
    return s


def word(pron: Column) -> Column:
    """Syllables of one word, a hyphen where the joint would be read otherwise."""
    vowel = "[aeiou]"

    def step(acc: Column, s: Column) -> Column:
        split = s.rlike(f"^{vowel}") | (acc.rlike(f"{vowel}$") & s.startswith("ng"))
        return F.when(acc == "", s).when(split, F.concat(acc, F.lit("-"), s)).otherwise(F.concat(acc, s))

    return F.aggregate(F.transform(F.split(pron, "[-+]"), syllable), F.lit(""), step)


def layout(pron: Column, kind: Column) -> Column:
    """text: words apart; place: apart with capitals; person: one word with a capital; word: one word."""
    ws = F.transform(F.split(pron, " "), word)
    cap = lambda w: F.concat(F.upper(F.substring(w, 1, 1)), F.substring(w, 2, 1000))
    return F.when(kind == "place", F.array_join(F.transform(ws, cap), " ")).when(kind == "person", cap(F.array_join(ws, ""))).otherwise(F.array_join(ws, " "))
