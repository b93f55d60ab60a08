"""PII surrogates: each detected entity is replaced by a keyed one of its own type, format, script and gender.

A replacement is a keyed permutation of all entities of the same format (an additive Feistel network over the
letters and digits, each with its own radix; in a narrow format a shift, which leaves nothing in place), so distinct entities stay
distinct and every mention of an entity, anywhere in the corpus, gets the same replacement.  Letters keep script, case and whether
they are a vowel; a card number keeps its check-digit state, an address its octet ranges, a phone number its country and area
codes, a mail address its top-level domain and the identity of its domain.  A name is replaced word by word, with or without its
title and inside mail addresses: listed given names by others of their gender, other given names by ones with an ending of the
gender their title or list tells, surnames by surnames.  A name found in a text is also found there without its title, in full
or by the surname.  A corpus-wide check finds replacements that change nothing, that two entities share, or that are themselves
entities of the corpus (but for narrow formats, where that can't be helped); those get another round of the permutation
until none is left, and an error tells if some stay.

Defined cases: a null text stays null; an empty or clean text stays as it is; overlapping finds go to the kind
listed first; letters without others of their script and kind stay; repeated rows are treated alike; other columns stay, and
a caller's column named like one of the results keeps its name (the result's gets an underscore); an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata
from collections.abc import Iterator
from functools import lru_cache
from math import prod

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep_table

#: Replacements that had to be drawn again are few (entities squared over the size of the format); more is an error.
MOST_REDRAWN = 100_000
# Titles, and common given names by gender.
MALE_TITLES, FEMALE_TITLES = ("Mr", "Herr", "Herrn", "Monsieur", "Señor", "Sr", "M"), ("Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Señora", "Sra")
MALE_NAMES = ("James", "John", "Robert", "Michael", "David", "Thomas", "Paul", "Peter", "Hans", "Jean", "Pierre", "Carlos", "José", "Luis", "Martin", "Daniel")
FEMALE_NAMES = ("Mary", "Anna", "Maria", "Laura", "Julia", "Sophie", "Marie", "Claire", "Emma", "Elena", "Carmen", "Lucía", "Susan", "Linda", "Sarah", "Eva")
_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
_NAME = r"[^\W\d_]+(?:[-'][^\W\d_]+)*"
KINDS = (
    ("email", re.compile(r"(?<![\w.+-])[A-Za-z0-9_+-]+(?:\.[A-Za-z0-9_+-]+)*@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}(?![A-Za-z0-9-])")),
    ("iban", re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?:[ ]?[A-Z0-9]{4}){3,7}(?:[ ]?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")),
    ("card", re.compile(r"(?<![\w+-])(?:\d[ -]?){12,18}\d(?![\w-])")),
    ("ssn", re.compile(r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])")),
    ("ip", re.compile(rf"(?<![\w.]){_OCTET}(?:\.{_OCTET}){{3}}(?![\w]|\.\d)")),
    ("phone", re.compile(r"(?<![\w+.])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)[ .-]?|\d{2,4}[ .-])\d{3,4}[ .-]\d{3,4}(?![\w-])|(?<![\w+.])\+\d{8,14}(?!\w)")),
    ("name", re.compile(rf"(?<!\w)(?:{'|'.join((*MALE_NAMES, *FEMALE_NAMES))}) (?=[^\W\d_a-z]){_NAME}|(?<!\w)(?:{'|'.join(sorted((*MALE_TITLES, *FEMALE_TITLES), key=len, reverse=True))})\.? {_NAME}(?: {_NAME})?")),
)
_QUICK = re.compile(r"[@\d]|(?<!\w)(?:M|Mrs?|Ms|Miss|Mme|Herrn?|Frau|Monsieur|Madame|Señora?|Sra?)\.? |(?<!\w)(?:" + "|".join((*MALE_NAMES, *FEMALE_NAMES)) + r") [^\W\d_a-z]")
NAME_ROLES = ("given_f", "given_m", "surname")
_ALPHABETS = tuple(a for a in ("aeiou", "bcdfghjklmnpqrstvwxyz", "áéíóúàèìòùâêîôûäëïöü", "ñçß", "αεηιουω", "βγδζθκλμνξπρσςτφχψ", "аеёиоуыэюя", "бвгджзйклмнпрстфхцчшщъь"))
_CLASS = {c: a for a in (*_ALPHABETS, "0123456789") for c in a}
#: Strings of a format under which it is narrow.
NARROW = 5_000
# Endings of given names, female and male, by the first letters of a script's alphabet.
_ENDINGS = (("aeiou", "a", "o"), ("αεηιουω", "α", "ς"), ("аеёиоуыэюя", "а", "н"))


@lru_cache(4096)
def _alphabet(c: str) -> str:
    """The letters or digits that may stand for `c`, itself among them; of other scripts those of its block and kind."""
    own = _CLASS.get(c.lower())
    if own is None and c.isalpha():
        own = "".join(x for x in map(chr, range(ord(c) & ~63, (ord(c) | 63) + 1)) if unicodedata.category(x) == unicodedata.category(c))
    return own or ""


def formats(value: str) -> int:
    """How many strings have the format of `value`."""
    return prod(len(a) for a in map(_alphabet, value) if a)


def luhn(digits: str) -> int:
    """The check digit that `digits` lack."""
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (2 if i % 2 == 0 else 1)
        total += d - 9 if d > 9 else d
    return -total % 10


def permute(value: str, key: str, tweak: str) -> str:
    """A keyed bijection on the strings of the same shape: each letter or digit stays in its own alphabet."""
    places = [(i, a) for i, a in enumerate(map(_alphabet, value)) if len(a) > 1]
    if not places:
        return value
    digits = [a.index(value[i].lower() if value[i].lower() in a else value[i]) for i, a in places]
    radix = [len(a) for _, a in places]
    shape = "".join(a[0] for _, a in places)
    total = prod(radix)
    if total < NARROW:
        rank = 0
        for d, r in zip(digits, radix):
            rank = rank * r + d
        seed = hashlib.blake2b(f"{tweak}|{shape}".encode(), key=key.encode()[:64], digest_size=8).digest()
        rank = (rank + 1 + int.from_bytes(seed, "big") % (total - 1)) % total
        for i in range(len(digits) - 1, -1, -1):
            rank, digits[i] = divmod(rank, radix[i])
        return _written(value, places, digits)
    cut = max(1, len(digits) // 2)
    for turn in range(8):
        low, high = (range(cut), range(cut, len(digits))) if turn % 2 else (range(cut, len(digits)), range(cut))
        seed = f"{tweak}|{shape}|{turn}|{','.join(str(digits[i]) for i in low)}"
        pad = int.from_bytes(hashlib.blake2b(seed.encode(), key=key.encode()[:64], digest_size=max(16, min(64, len(digits)))).digest(), "big")
        for i in high:
            pad, x = divmod(pad, radix[i]) if pad else (int.from_bytes(hashlib.blake2b(f"{seed}|{i}".encode(), key=key.encode()[:64]).digest(), "big"), 0)
            digits[i] = (digits[i] + x) % radix[i]
    return _written(value, places, digits)


def _written(value: str, places: list[tuple[int, str]], digits: list[int]) -> str:
    out = list(value)
    for (i, a), d in zip(places, digits):
        out[i] = a[d].upper() if value[i].isupper() and a[d].upper() != a[d] and len(a[d].upper()) == 1 else a[d]
    return "".join(out)


def _digits_again(value: str, new: str) -> str:
    """`value` with its digits replaced by those of `new`, in order."""
    it = iter(new)
    return "".join(next(it) if c.isdigit() else c for c in value)


def canonical(kind: str, value: str) -> str:
    """What mentions of one entity share."""
    if kind in ("card", "phone", "iban"):
        return "".join(c for c in value if c.isalnum())
    return value.lower() if kind in ("email", *NAME_ROLES) else value


def gender_of(title: str) -> str:
    title = title.rstrip(".")
    return "f" if title in FEMALE_TITLES else "m" if title in MALE_TITLES else ""


def listed_gender(word: str) -> str:
    word = word.capitalize()
    return "f" if word in FEMALE_NAMES else "m" if word in MALE_NAMES else ""


def name_words(value: str, genders: dict[str, str] | None = None) -> list[tuple[str, str]]:
    """(word, role) of a name: "" for a title, given_f or given_m, surname.  `genders` tells those of other given names."""
    first, *rest = value.split(" ")
    title = gender_of(first) if rest else ""
    names = rest if title else [first, *rest]
    out = [(first, "")] if title else []
    for i, w in enumerate(names):
        given = i == 0 and len(names) > 1
        out.append((w, f"given_{title or (genders or {}).get(w.lower()) or listed_gender(w) or 'm'}" if given else "surname"))
    return out


def genders_in(names: list[str]) -> dict[str, str]:
    """Gender of the given names that a title tells."""
    told = ((n.split(" "), gender_of(n.split(" ")[0])) for n in names)
    return {w[1].lower(): g for w, g in told if g and len(w) > 2}


def name_word(word: str, role: str, key: str, turn: int) -> str:
    """The replacement of one word of a name."""
    pool = {"given_f": FEMALE_NAMES, "given_m": MALE_NAMES}.get(role, ())
    known = word.capitalize()
    if known in pool and not turn:
        shift = 1 + int.from_bytes(hashlib.blake2b(role.encode(), key=key.encode()[:64]).digest(), "big") % (len(pool) - 1)
        new = pool[(pool.index(known) + shift) % len(pool)]
        return new.lower() if word.islower() else new.upper() if word.isupper() and len(word) > 1 else new
    new = permute(word, key, f"{role}{turn}")
    if pool and len(word) > 2:
        for letters, female, male in _ENDINGS:
            if any(c in letters for c in word.lower()):
                return new[:-1] + (female if role == "given_f" else male)
    return new


def surrogate(kind: str, value: str, key: str, turn: int = 0, turns: dict[tuple[str, str], int] | None = None, genders: dict[str, str] | None = None) -> str:
    """The replacement of an entity; `turn` further rounds give others, `turns` those of the words of names."""
    tweak = f"{kind}{turn}"
    again = lambda w, role: (turns or {}).get((role, w.lower()), 0)
    if kind in NAME_ROLES:
        return name_word(value, kind, key, turn)
    if kind == "name":
        return " ".join(name_word(w, role, key, again(w, role)) if role else w for w, role in name_words(value, genders))
    if kind == "email":
        local, _, domain = value.partition("@")
        labels, _, top = domain.rpartition(".")
        parts = re.split(r"([._+-])", local)
        for i, w in enumerate(parts):
            role = f"given_{listed_gender(w)}" if listed_gender(w) else "surname"
            # words of names are replaced as in names
            parts[i] = name_word(w, role, key, again(w, role)) if w.isalpha() and len(w) > 2 and not turn else permute(w, key, f"{tweak}|{domain.lower()}|{i}|{len(parts)}")
        return f"{''.join(parts)}@{permute(labels, key, 'domain')}.{top}"
    if kind == "card":
        d = "".join(c for c in value if c.isdigit())
        new = permute(d[:-1], key, tweak)
        return _digits_again(value, new + str((luhn(new) + int(d[-1]) - luhn(d[:-1])) % 10))
    if kind == "phone":
        d = "".join(c for c in value if c.isdigit())
        keep = max(0, len(d) - 7)
        return _digits_again(value, d[:keep] + permute(d[keep:], key, f"{tweak}|{d[:keep]}"))
    if kind == "ip":
        octets = [int(x) for x in value.split(".")]
        for i in range(8):
            at = i % 4
            rest = ".".join(str(o) for j, o in enumerate(octets) if j != at)
            pad = int.from_bytes(hashlib.blake2b(f"{tweak}|{i}|{rest}".encode(), key=key.encode()[:64], digest_size=8).digest(), "big")
            octets[at] = (octets[at] + pad) % 256
        return ".".join(map(str, octets))
    if kind == "iban":
        compact = canonical(kind, value)
        it = iter(compact[:2] + permute(compact[2:], key, tweak))
        return "".join(next(it) if c.isalnum() else c for c in value)
    return permute(value, key, tweak)


def detect(text: str | None) -> list[tuple[int, int, str]]:
    """(start, end, kind) in code points, in order, not overlapping; kinds listed first win."""
    if not text or not _QUICK.search(text):
        return []
    found: list[tuple[int, int, str]] = []
    taken: list[tuple[int, int]] = []
    for kind, pattern in KINDS:
        for m in pattern.finditer(text):
            a, e = m.span()
            if kind == "name" and any(w[0].islower() for w in m[0].split(" ")[1:2]):
                continue
            if kind == "name":
                words = m[0].split(" ")
                if len(words) > 2 and words[2][0].islower():
                    e = a + len(" ".join(words[:2]))
            if kind == "card" and not 13 <= sum(c.isdigit() for c in m[0]) <= 19:
                continue
            if not any(x < e and a < z for x, z in taken):
                found.append((a, e, kind))
                taken.append((a, e))
    # the same people without their title
    people = {" ".join(w for w, role in name_words(text[a:e]) if role) for a, e, kind in found if kind == "name"}
    people |= {p.split(" ")[-1] for p in people}
    people = {p for p in people if len(p) > 2 and p[0].isupper()}
    if people:
        for m in re.finditer(rf"(?<![\w@])(?:{'|'.join(map(re.escape, sorted(people, key=lambda p: (-len(p), p))))})(?![\w@])", text):
            if not any(x < m.end() and m.start() < z for x, z in taken):
                found.append((*m.span(), "name"))
                taken.append(m.span())
    return sorted(found)


def entities(text: str | None) -> set[tuple[str, str]]:
    """(kind, canonical value) of a text's entities; of names their words."""
    found = [(kind, text[a:e]) for a, e, kind in detect(text)]
    genders = genders_in([v for kind, v in found if kind == "name"])
    out = {(kind, canonical(kind, v)) for kind, v in found if kind != "name"}
    return out | {(role, w.lower()) for kind, v in found if kind == "name" for w, role in name_words(v, genders) if role}


def _entities(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.RecordBatch]:
    for b in batches:
        seen: set[tuple[str, str]] = set()
        for text in b.column(0).to_pylist():
            seen |= entities(text)
        rows = [(k, v, canonical(k, surrogate(k, v, key)), formats(v)) for k, v in sorted(seen)]
        cols = list(zip(*rows)) if rows else [[]] * 4
        yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.string()) for c in cols[:3]), pa.array([min(n, NARROW) for n in cols[3]], pa.int64())], names=["kind", "value", "new", "formats"])


def redrawn(docs: DataFrame, key: str, rounds: int = 10) -> dict[tuple[str, str], int]:
    """Entities of the corpus whose replacement is an entity or shared, with the rounds they need."""
    every = keep_table(docs.select("text").mapInArrow(lambda it: _entities(it, key), "kind string, value string, new string, formats long").distinct(), "entities")
    real = every.select("kind", F.col("value").alias("new"))

    def clashes(table: DataFrame) -> list:
        shared = table.groupBy("kind", "new").agg(F.count(F.lit(1)).alias("n"), F.min("value").alias("first")).where("n > 1")
        twice = table.join(shared, ["kind", "new"]).where("value <> first").select("kind", "value")
        taken = table.where(F.col("formats") >= NARROW).join(real, ["kind", "new"], "left_semi").select("kind", "value")
        same = table.where("value = new and formats > 1").select("kind", "value")
        bad = twice.unionByName(taken).unionByName(same).distinct()
        got = bad.limit(MOST_REDRAWN + 1).collect()
        if len(got) > MOST_REDRAWN:
            raise RuntimeError("more clashing surrogates than can be held; formats are too narrow for this corpus: take another key or kind")
        return got

    turns: dict[tuple[str, str], int] = {}
    table = every
    for turn in range(1, rounds + 1):
        bad = clashes(table)
        if not bad:
            break
        for r in bad:
            turns[r.kind, r.value] = turn
        fresh = docs.sparkSession.createDataFrame([(k, v, canonical(k, surrogate(k, v, key, t, turns)), min(formats(v), NARROW)) for (k, v), t in turns.items()], "kind string, value string, new string, formats long")
        table = every.join(F.broadcast(fresh.select("kind", "value")), ["kind", "value"], "left_anti").unionByName(fresh)
    else:
        if clashes(table):
            raise RuntimeError(f"some surrogates still clash after {rounds} rounds: take another key")
    return turns


def replace_entities(docs: DataFrame, key: str = "surrogates-of-this-corpus") -> DataFrame:
    """`docs` with `text` rewritten, and n_entities, kinds and spans (kind:start:end of the old text; joined)."""
    turns = redrawn(docs, key)
    names, ours = docs.columns, ["n_entities", "kinds", "spans"]
    for i, n in enumerate(ours):
        while n.lower() in {x.lower() for x in names}:
            n += "_"
        ours[i] = n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = b.schema.get_field_index("text")
            texts, counts, kinds, spans = [], [], [], []
            for text in b.column(at).to_pylist():
                found = detect(text)
                parts, last = [], 0
                genders = genders_in([text[a:e] for a, e, kind in found if kind == "name"])
                for a, e, kind in found:
                    old = text[a:e]
                    parts += [text[last:a], surrogate(kind, old, key, turns.get((kind, canonical(kind, old)), 0), turns, genders)]
                    last = e
                texts.append("".join([*parts, text[last:]]) if found else text)
                counts.append(len(found))
                kinds.append(",".join(sorted({k for _, _, k in found})))
                spans.append(",".join(f"{k}:{a}:{e}" for a, e, k in found))
            cols = [pa.array(texts, pa.string()) if i == at else b.column(i) for i in range(len(names))]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(counts, pa.int64()), pa.array(kinds, pa.string()), pa.array(spans, pa.string())], names=[*names, *ours])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return docs.mapInArrow(run, f"{fields}, `{ours[0]}` long, `{ours[1]}` string, `{ours[2]}` string")
