"""Column functions over the Latin inventory: letters, syllables, pronunciation rules and roman spelling."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# The letters of the inventory.
VOWELS = "aeiouyàáâäãåèéêëìíîïòóôöõùúûüýÿæœ"
CONSONANTS = "bcdfghjklmnpqrstvwxzßçñ"
LETTERS = VOWELS + CONSONANTS
WORD = f"[{LETTERS}]+"
#: Accent folding; è and ê are the open vowel E.
FOLD = ("àáâäãåéëìíîïòóôöõùúûüýÿæœèê", "aaaaaaeeiiiiooooouuuuyyaoEE")
STOPS = "ptkbdgcqx"
SONORANTS = "lmnrwj"
START, END, EDGE = "<s>", "</s>", "#"
MAX_CHARS = 200
LONGEST = 10
UNKNOWN_COST = 20_000_000


def words(text: Column) -> Column:
    """Letter runs in lower case; null has none."""
    return F.coalesce(F.regexp_extract_all(F.lower(text), F.lit(f"({WORD})"), F.lit(1)), F.array().cast("array<string>"))


def chunks(text: Column) -> Column:
    """Letter runs joined by single spaces, in lower case; split at everything else, so long ones need no deep match."""
    plain = F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), f"[^{LETTERS} ]+", "\n")
    return F.filter(F.transform(F.split(plain, " {2,}|\n"), lambda c: F.trim(c)), lambda c: c != "")


def syllables(word: Column) -> Column:
    """A nucleus takes one consonant before it; a leading cluster stays with the first nucleus."""
    barred = F.regexp_replace(word, f"([{CONSONANTS}]?[{VOWELS}]+)", "|$1")
    return F.split(F.regexp_replace(barred, f"^([{CONSONANTS}]*)\\|", "$1"), "\\|")


def chunk_syllables(chunk: Column) -> Column:
    """Syllables of all words of a chunk, in order."""
    return F.flatten(F.transform(F.split(chunk, " "), syllables))


def classes(form: Column) -> Column:
    return F.translate(form, LETTERS, "V" * len(VOWELS) + "C" * len(CONSONANTS))


def vowelless(form: Column) -> Column:
    return ~form.rlike(f"[{VOWELS}]")


def part(form: Column, i: int) -> Column:
    """1 onset, 2 nucleus, 3 coda (a form without vowel is all onset)."""
    return F.regexp_extract(form, f"^([{CONSONANTS}]*)([{VOWELS}]*)([{CONSONANTS}]*)$", i)


def let(value: Column, use) -> Column:
    """use(value), the value being worked out once however often it is used."""
    return F.get(F.transform(F.array(value), use), 0)


def _onset(onset: Column, nucleus: Column) -> Column:
    soft = F.substring(nucleus, 1, 1).isin(*"eiéèêëíîï")
    c = F.when(soft, F.replace(onset, F.lit("c"), F.lit("s"))).otherwise(F.replace(onset, F.lit("c"), F.lit("k")))
    out = F.replace(c, F.lit("ph"), F.lit("f"))
    return F.replace(F.translate(out, "qçß", "kss"), F.lit("ñ"), F.lit("nj"))


def _coda(coda: Column) -> Column:
    return F.translate(F.replace(coda, F.lit("ng"), F.lit("N")), "bdgcqçñßx", "ptkkksnsk")


def _nucleus(nucleus: Column, coda: Column) -> Column:
    n = F.translate(nucleus, *FOLD)
    return F.when((coda == "") & (F.length(n) == 1), F.concat(n, n)).otherwise(n)


def _tone(coda: Column) -> Column:
    last = F.substring(coda, -1, 1)
    return F.when(coda == "", "0").when(last.isin(*STOPS), "1").when(last.isin(*SONORANTS), "2").when(F.substring(coda, -2, 2) == "ng", "2").otherwise("4")


def spoken(form: Column, link=None, voiced=None, lead=None, short=None, silent=None) -> Column:
    """One spoken form; each flag (Column or bool) applies one context rule where the form allows it."""
    on = lambda x: F.lit(bool(x)) if x is None or isinstance(x, bool) else x

    def sounds(p: Column) -> Column:
        raw, nuc, cod = p["o"], p["n"], p["c"]
        heard = F.when(on(silent) & cod.rlike("[st]$"), F.regexp_replace(cod, "[st]$", "")).otherwise(cod)
        onset = F.when(on(voiced) & (raw == "s"), "z").otherwise(_onset(raw, nuc))

        def body(x: Column) -> Column:
            lead_ok = on(lead) & (F.length(raw) >= 2)
            first = F.when(lead_ok, F.concat(F.substring(x["onset"], 1, 1), F.lit("a1+"), F.substring(x["onset"], 2, 20))).otherwise(x["onset"])
            cut = on(short) & nuc.isin("ai", "ei") & (cod.startswith("s") | cod.startswith("ch"))
            long = _nucleus(nuc, x["coda"])
            whole = F.concat(first, F.when(cut, F.substring(long, 1, 1)).otherwise(long), _coda(x["coda"]), _tone(x["coda"]))
            link_ok = on(link) & F.substring(cod, -1, 1).isin(*STOPS)
            return F.concat(whole, F.when(link_ok, F.concat(F.lit("+"), F.substring(_coda(cod), -1, 1), F.lit("a1"))).otherwise(F.lit("")))

        return let(F.struct(heard.alias("coda"), onset.alias("onset")), body)

    bare = F.concat(_onset(form, F.lit("")), F.lit("a3"))
    return F.when(vowelless(form), bare).otherwise(let(F.struct(*(part(form, i).alias(k) for i, k in enumerate("onc", 1))), sounds))


def gold(prev: Column, cur: Column, nxt: Column, lang: Column) -> Column:
    """The synthetic truth: which rule applies follows from the neighbours in the word and the language."""
    return spoken(cur, short=F.lit(True), **rules(prev, nxt, lang))


def rules(prev: Column, nxt: Column, lang: Column) -> dict[str, Column]:
    """The context rules that apply between these neighbours."""
    first, last = prev == EDGE, nxt == EDGE
    return {
        "link": ~last & F.substring(nxt, 1, 1).isin(*"rlmn"),
        "voiced": ~first & prev.rlike(f"[{VOWELS}]$"),
        "lead": first & ~last,
        "silent": first & last & (lang == "fr"),
    }


def rule_candidates(form: Column) -> Column:
    """All pronunciations that the rules allow, the plain one first."""
    return F.array_distinct(F.array(spoken(form, short=True), spoken(form), spoken(form, short=True, link=True), spoken(form, short=True, voiced=True), spoken(form, short=True, lead=True), spoken(form, short=True, lead=True, link=True), spoken(form, short=True, voiced=True, link=True), spoken(form, short=True, silent=True)))


def roman(pron: Column) -> Column:
    """Roman spelling of one syllable: tones, length and joins go; N is ng, E is ae; final w is o, final j is i."""
    s = F.regexp_replace(pron, "[0-4+]", "")
    for v in "aeiouyE":
        s = F.replace(s, F.lit(v + v), F.lit(v))
    s = F.regexp_replace(F.regexp_replace(s, "w$", "o"), "j$", "i")
    return F.replace(F.replace(s, F.lit("N"), F.lit("ng")), F.lit("E"), F.lit("ae"))


def join_syllables(romans: Column) -> Column:
    """One word; a hyphen goes before a vowel, and before ng after a vowel."""
    vowel = "[aeiouy]"

    def step(acc: Column, s: Column) -> Column:
        split = s.rlike(f"^{vowel}") | (acc.rlike(f"{vowel}$") & s.startswith("ng"))
        return F.when(acc == "", s).otherwise(F.when(split, F.concat(acc, F.lit("-"), s)).otherwise(F.concat(acc, s)))

    return F.aggregate(romans, F.lit(""), step)


def capital(word: Column) -> Column:
    return F.concat(F.upper(F.substring(word, 1, 1)), F.substring(word, 2, 10_000))


#: One letter for one letter, without accents.
PLAIN = ("àáâäãåèéêëìíîïòóôöõùúûüýÿæœßçñ", "aaaaaaeeeeiiiiooooouuuuyyaoscn")
