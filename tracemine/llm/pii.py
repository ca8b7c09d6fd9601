"""Personal data replaced by keyed, type-consistent surrogates.

An entity's characters are permuted inside their own classes (digits, lower and upper case
letters of a script, hexadecimal digits) by a keyed permutation of all strings of its
format, so a surrogate has the length, script and punctuation of its original. Surnames are
permuted by groups of consonants and of vowels, so that they can be pronounced; Russian endings, which
tell the gender, stay. Dates of birth change places with dates of 1900 to 2099. A permutation
keeps distinct entities distinct and one entity the same in every document, without a
table of what was seen. Names are replaced word by word: a word has one surrogate wherever it
stands in a name, and further mentions of a found name's words in the same document are
entities of kind name too. Given names from the name lists change places with names of the same
gender and script.

Inside a document no two entities share a surrogate and no surrogate equals an original of
its kind. An entity whose surrogate would do so takes a later one on its permutation's cycle,
in this document only; all others have the same surrogate in every document. Where all strings
of a format are taken (a list of given names, very short words), the surrogate leaves the format.

Mentions are found by equal spelling, the possessive 's and hyphens aside: inflected or
upper-case forms, initials and nicknames are not. A name's word that is also a common word is
replaced wherever the document has it with a capital letter.

Edge cases: null texts stay null and empty ones empty; texts without an entity are returned
as they are; repeated rows get the same result; entities inside others are not replaced
twice; very long texts are searched whole.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Callable, Iterator, Sequence
from datetime import date
from functools import lru_cache

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracemine.llm.common import stage

KINDS = ("email", "secret", "ip", "ip6", "phone", "iban", "ssn", "card", "birth", "name")

# Given names by script and gender.
NAMES = {
    ("latin", "f"): "Anna Maria Julia Laura Sofia Elena Clara Emma Alice Emily Sarah Jessica Jennifer Linda Susan Karen Nancy Lisa Sandra Ashley Kimberly Donna Michelle Carol Amanda Melissa Deborah Stephanie Rebecca Katharina Ursula Monika Sabine Petra Brigitte Ingrid Camille Chloé Manon Léa Inès Juliette Carmen Lucía Isabel Pilar Dolores Mary Patricia Elizabeth Barbara Margaret".split(),
    ("latin", "m"): "James John Robert Michael William David Richard Joseph Thomas Charles Christopher Daniel Matthew Anthony Mark Donald Steven Paul Andrew Joshua Kenneth Kevin Brian George Edward Peter Hans Klaus Jürgen Wolfgang Dieter Stefan Matthias Pierre Jean Jacques Louis Antoine Julien Nicolas François Carlos Juan José Miguel Javier Alejandro Fernando Pablo Diego Luis Manuel Rafael".split(),
    ("cyrillic", "f"): "Анна Мария Елена Ольга Наталья Ирина Татьяна Светлана Екатерина Юлия".split(),
    ("cyrillic", "m"): "Иван Алексей Сергей Дмитрий Андрей Михаил Николай Владимир Павел Олег".split(),
}
# Forms of address by gender.
TITLES = {"f": "Mrs Ms Miss Madam Frau Madame Mme Mademoiselle Señora Sra Doña".split(), "m": "Mr Mister Sir Herr Monsieur Señor Sr Don".split(), "": "Dr Prof Professor".split()}
# Alphabets whose letters change places among themselves.
ALPHABETS = (
    "0123456789",
    "abcdefghijklmnopqrstuvwxyz",
    "ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "àáâãäåæçèéêëìíîïñòóôõöøùúûüýÿß",
    "ÀÁÂÃÄÅÆÇÈÉÊËÌÍÎÏÑÒÓÔÕÖØÙÚÛÜÝ",
    "абвгдежзийклмнопрстуфхцчшщъыьэюяё",
    "АБВГДЕЖЗИЙКЛМНОПРСТУФХЦЧШЩЪЫЬЭЮЯЁ",
    "αβγδεζηθικλμνξοπρστυφχψωάέήίόύώς",
    "ΑΒΓΔΕΖΗΘΙΚΛΜΝΞΟΠΡΣΤΥΦΧΨΩ",
)
# Months of written dates.
MONTHS = "January February March April May June July August September October November December".split()
# Words before a date of birth.
BIRTH = "born|date of birth|birth date|birthday|dob|geboren am|geburtsdatum|né le|née le|date de naissance|nacido el|nacida el|fecha de nacimiento"
# Endings of Russian surnames, longest first.
ENDINGS = "ская ский ова ева ина ов ев ин".split()
# Groups of consonants at the start of a word and later, and groups of vowels.
GROUPS = {
    "start": "b c d f g h j k l m n p r s t v w z bl br ch cl cr dr fl fr gl gr kl kn kr pf ph pl pr sc sh sk sl sm sn sp st sw th tr tw wr zw chr sch scr spl spr str thr".split(),
    "later": "b c d f g h j k l m n p r s t v w z ck ch ct ff ft gg gh hl hm hn hr ld lf lk ll lm ln lp ls lt lz mb mm mp nb nc nd nf ng nk nn ns nt nz pp ps pt rb rc rd rf rg rk rl rm rn rp rr rs rt rv rz sk sm sp ss st th tt tz cht ght ldt lst mpf nch ndr ngl nst nth rch rdt rst rth sch tch tsch".split(),
    "vowels": "a e i o u y ai au ea ee ei eu ia ie io oa oi oo ou ue".split(),
}
# Letters that are consonants or vowels; other letters of a word change places inside ALPHABETS.
SOUNDS = ("bcdfghjklmnpqrstvwxz", "aeiouy", "бвгджзйклмнпрстфхцчшщ", "аеиоуыэюяё")
_CLASS = {c: (a, i) for a in ALPHABETS for i, c in enumerate(a)}
_POOL = {n: (pool, i) for pool in NAMES.values() for i, n in enumerate(pool)}
_ADDRESS = "|".join(regex.escape(t) for group in TITLES.values() for t in group)
_GIVEN = "|".join(sorted(_POOL, key=len, reverse=True))

#: Kinds in the order in which they are tried at a place.
PATTERN = regex.compile(
    r"(?P<email>(?<![\w.%+\-])[\w.%+\-]+@[\p{L}\d\-]+(?:\.[\p{L}\d\-]+)+)"
    r"|\b(?i:api[_\-]?key|access[_\-]?key|secret|token|passw(?:or)?d)\b[ \t]*[=:][ \t]*[\"']?(?P<secret>[A-Za-z0-9_\-/+.]{8,})"
    r"|(?<![\w])(?P<secret2>[0-9a-f]{32,}|AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{20,}|sk-[A-Za-z0-9]{20,})(?!\w)"
    r"|(?<![\w:.])(?P<ip6>(?=[\dA-Fa-f:]*\d)(?:[\dA-Fa-f]{1,4}:){7}[\dA-Fa-f]{1,4}|(?=[\dA-Fa-f:]*\d)[\dA-Fa-f]{1,4}(?::[\dA-Fa-f]{1,4}){0,5}::(?:[\dA-Fa-f]{1,4}(?::[\dA-Fa-f]{1,4}){0,5})?)(?![\w:])"
    r"|(?<![\d.])(?P<ip>(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d))(?!\d|\.\d)"
    r"|\b(?i:" + BIRTH + r")[ \t]*[:=]?[ \t]+(?P<birth>\d{1,2}[./\-]\d{1,2}[./\-]\d{4}|\d{4}-\d{2}-\d{2}|\d{1,2} (?:" + "|".join(MONTHS) + r") \d{4}|(?:" + "|".join(MONTHS) + r") \d{1,2}, \d{4})(?!\d)"
    r"|(?<![\w+])(?P<phone>\+\d{1,3}[ .\-]?\(?\d{1,4}\)?(?:[ .\-]?\d{2,4}){2,4}|\(\d{3}\)[ .\-]?\d{3}[ .\-]\d{4}|\d{3}[.\-]\d{3}[.\-]\d{4})(?!\d)"
    r"|(?<!\w)(?P<iban>[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?)(?!\w)"
    r"|(?<![\d\-])(?P<ssn>\d{3}-\d{2}-\d{4})(?![\d\-])"
    r"|(?<![\d])(?P<card>\d(?:[ \-]?\d){12,18})(?!\d)"
    r"|\b(?:" + _ADDRESS + r")\.?[ ](?P<name>\p{Lu}[\p{L}'\-]+(?:[ ]\p{Lu}[\p{L}'\-]+)?)"
    r"|\b(?P<name2>(?:" + _GIVEN + r")[ ]\p{Lu}[\p{L}'\-]+)"
)

#: The words of a name, without possessive endings.
WORD = regex.compile(r"(?P<core>[^ \-]+?)(?P<rest>(?:'s|')*)(?=[ \-]|$)")
#: Where a further mention of a name can stand.
CAPITAL = regex.compile(r"(?<!\w)\p{Lu}[\p{L}']++(?!\w)")
#: What any entity but an email, a key id or a run of hexadecimal digits holds: a phone, address, number,
#: date or IBAN has one of the first three, a secret the fourth, a long address the fifth.
HINT = regex.compile(
    r"\d(?:\.\d|[ \-]?\d[ \-]?\d|(?<=[A-Z]{2}\d)\d)"
    r"|[=:][ \t]*[\"']?[A-Za-z0-9_\-/+.]{8}|:[\dA-Fa-f]{0,4}:"
    r"|\b(?:" + _ADDRESS + r")\.? \p{Lu}|\b(?:" + _GIVEN + r") \p{Lu}"
)
MARKS = ("@", "AKIA", "sk-", "ghp_", "gho_", "ghu_", "ghs_", "ghr_")
HEX = regex.compile(r"[0-9a-f]{32}")


def may_hold(text: str) -> bool:
    """False only where PATTERN matches nowhere."""
    if any(m in text for m in MARKS) or HINT.search(text):
        return True
    # Hexadecimal digits hold no space, so only a long word has 32 of them.
    return max(map(len, text.split()), default=0) >= 32 and HEX.search(text) is not None


def _number(key: bytes, *parts: object) -> int:
    return int.from_bytes(hashlib.blake2b("\x1f".join(map(str, parts)).encode(), key=key, digest_size=32).digest(), "big")


def _wide(key: bytes, below: int, *parts: object) -> int:
    """A keyed number below ``below``, however large that is."""
    need = below.bit_length() + 64
    out, i = 0, 0
    while i * 256 < need:
        out = (out << 256) | _number(key, i, *parts)
        i += 1
    return out % below


def permute(x: int, size: int, key: bytes, tweak: str) -> int:
    """A keyed permutation of range(size): a Feistel network walked back into the range."""
    if size < 2:
        return x
    a = max(2, 1 << ((size.bit_length() + 1) // 2))
    b = -(-size // a)
    while True:
        left, right, m, n = x // b, x % b, a, b
        for i in range(8):
            left, right, m, n = right, (left + _wide(key, m, tweak, i, right, size)) % m, n, m
        x = left * n + right
        if x < size:
            return x


def scramble(text: str, key: bytes, tweak: str) -> str:
    """``text`` with every letter and digit moved inside its class; the rest stays."""
    if len(text) >= 16 and all(c in "0123456789abcdef" for c in text) and not text.isdigit():
        # Walk on past results without a letter: they are no longer of this kind.
        while (text := _moved(text, key, tweak, True)).isdigit():
            pass
        return text
    return _moved(text, key, tweak, False)


def _moved(text: str, key: bytes, tweak: str, hexadecimal: bool) -> str:
    spots = [(i, *(("0123456789abcdef", int(c, 16)) if hexadecimal else _CLASS[c])) for i, c in enumerate(text) if hexadecimal or c in _CLASS]
    size, value = 1, 0
    for _, alphabet, digit in spots:
        value = value * len(alphabet) + digit
        size *= len(alphabet)
    value = permute(value, size, key, f"{tweak}/{[len(a) for _, a, _ in spots]}")
    out = list(text)
    for i, alphabet, _ in reversed(spots):
        value, digit = divmod(value, len(alphabet))
        out[i] = alphabet[digit]
    return "".join(out)


def _email(x: str, key: bytes, tweak: str) -> str:
    local, _, domain = x.partition("@")
    if regex.search(r"(?:^|\.)example\.(?:com|org|net)$|\.(?:example|test|invalid)$", domain):
        return scramble(local, key, tweak + domain) + "@" + domain
    labels, _, top = domain.rpartition(".")
    return scramble(local, key, tweak + domain) + "@" + scramble(labels, key, "domain") + "." + top + ".example"


def _ip(x: str, key: bytes, tweak: str) -> str:
    value = 0
    for part in x.split("."):
        value = value * 256 + int(part)
    value = permute(value, 1 << 32, key, tweak)
    return ".".join(str((value >> s) & 255) for s in (24, 16, 8, 0))


def _ip6(x: str, key: bytes, tweak: str) -> str:
    """Hexadecimal digits move, groups keep their lengths; results without a digit are walked past."""
    digits = "0123456789ABCDEF" if x.upper() == x else "0123456789abcdef"
    spots = [i for i, c in enumerate(x) if c != ":"]
    while True:
        value = permute(int("".join(x[i] for i in spots), 16), 16 ** len(spots), key, f"{tweak}/{len(spots)}")
        out = list(x)
        for i, c in zip(spots, f"{value:0{len(spots)}x}", strict=True):
            out[i] = digits[int(c, 16)]
        x = "".join(out)
        if any(c.isdigit() for c in x):
            return x


_FIRST, _LAST = date(1900, 1, 1).toordinal(), date(2099, 12, 31).toordinal()


def _birth(x: str, key: bytes, tweak: str) -> str:
    """Another date in the same order, with the same marks and leading zeros; what is no date of 1900 to 2099 is scrambled."""
    parts = regex.split(r"([./\- ,]+)", x)
    named = [i for i in (0, 2) if parts[i] in MONTHS]
    if named:
        y, m, d = 4, named[0], 2 - named[0]
    elif len(parts[0]) == 4:
        y, m, d = 0, 2, 4
    else:
        y, m, d = (4, 0, 2) if int(parts[2]) > 12 else (4, 2, 0)
    month = MONTHS.index(parts[m]) + 1 if named else int(parts[m])
    try:
        old = date(int(parts[y]), month, int(parts[d])).toordinal()
    except ValueError:
        old = 0
    if not _FIRST <= old <= _LAST:
        return scramble(x, key, tweak)
    new = date.fromordinal(_FIRST + permute(old - _FIRST, _LAST - _FIRST + 1, key, f"{tweak}/{y}{m}"))
    padded = any(len(parts[i]) == 2 and parts[i][0] == "0" for i in (m, d)) or len(parts[0]) == 4
    show = lambda n: f"{n:02d}" if padded else str(n)
    parts[y], parts[d] = str(new.year), show(new.day)
    parts[m] = MONTHS[new.month - 1] if named else show(new.month)
    return "".join(parts)


def _phone(x: str, key: bytes, tweak: str) -> str:
    code = regex.match(r"\+\d{1,3}(?=[ .\-(])", x)
    at = code.end() if code else 0
    return x[:at] + scramble(x[at:], key, tweak)


def _iban(x: str, key: bytes, tweak: str) -> str:
    return x[:2] + scramble(x[2:], key, tweak + x[:2])


def _word(x: str, key: bytes, tweak: str) -> str:
    if x in _POOL:
        pool, i = _POOL[x]
        return pool[permute(i, len(pool), key, tweak + pool[0])]
    # Walk on past given names, possessive endings and other formats: these are not words of this kind.
    kind, spots = _sounds(x)
    while True:
        x = _respelled(x, spots, kind, key, tweak)
        again, spots = _sounds(x)
        if again == kind and x not in _POOL and not x.endswith("'s"):
            return x


_BY_SIZE = {(place, n): [g for g in groups if len(g) == n] for place, groups in GROUPS.items() for n in range(1, 5)}


def _sounds(word: str) -> tuple[str, list[tuple[int, Sequence[str]]]]:
    """(format, spots) of a surname: the format names the groups, a spot is a place and what may stand there.

    Groups of the lists move as a whole, other letters one by one.
    """
    low = word.lower()
    if len(low) != len(word):
        low = word
    ending = next((e for e in ENDINGS if low.endswith(e) and len(low) > len(e) + 1), "")
    spots: list[tuple[int, Sequence[str]]] = []
    kind = []
    for m in regex.finditer(r"[bcdfghj-np-tvwxz]+|[aeiouy]+|.", low[: len(low) - len(ending)], regex.DOTALL):
        group, at = m[0], m.start()
        place = "vowels" if group[0] in SOUNDS[1] else "later" if at else "start"
        known = _BY_SIZE.get((place, len(group)), [])
        if group in known:
            spots.append((at, known))
            kind.append(f"{place}{len(group)}")
            continue
        for i, c in enumerate(group, at):
            letters = next((s for s in SOUNDS if c in s), None) or (_CLASS[c][0] if c in _CLASS else None)
            if letters:
                spots.append((i, letters))
            kind.append(f"{letters or c}")
    return "/".join([*kind, ending, "".join("U" if c.isupper() else "l" for c in word)]), spots


def _respelled(word: str, spots: list[tuple[int, Sequence[str]]], kind: str, key: bytes, tweak: str) -> str:
    """``word`` with its groups permuted among all words of its format, letter case as it was."""
    low = word.lower() if len(word.lower()) == len(word) else word
    size, value = 1, 0
    for at, choices in spots:
        value = value * len(choices) + choices.index(low[at : at + len(choices[0])])
        size *= len(choices)
    value = permute(value, size, key, f"{tweak}word/{kind}")
    out = list(low)
    for at, choices in reversed(spots):
        value, i = divmod(value, len(choices))
        out[at : at + len(choices[0])] = choices[i]
    return "".join(c.upper() if w.isupper() else c for c, w in zip(out, word, strict=True))


def words(name: str) -> list[str]:
    return [m["core"] for m in WORD.finditer(name)]


def _name(x: str, key: bytes, tweak: str) -> str:
    return WORD.sub(lambda m: _word(m["core"], key, tweak) + m["rest"], x)


def _checked(x: str) -> bool:
    """True if the last digit is the check digit of a payment card."""
    digits = [int(c) for c in x if c.isdigit()][::-1]
    return sum(digits[::2]) % 10 == -sum(sum(divmod(2 * d, 10)) for d in digits[1::2]) % 10


def _card(x: str, key: bytes, tweak: str) -> str:
    valid = _checked(x)
    while _checked(x := scramble(x, key, tweak)) != valid:
        pass
    return x


MAKERS: dict[str, Callable[[str, bytes, str], str]] = {"email": _email, "ip": _ip, "ip6": _ip6, "birth": _birth, "phone": _phone, "iban": _iban, "card": _card, "name": _name}


@lru_cache(maxsize=100_000)
def surrogate(kind: str, value: str, key: bytes, turn: int = 0) -> str:
    return MAKERS.get(kind, scramble)(value, key, f"{kind}/{turn}/")


def entities(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the entities of a text, in order, not overlapping."""
    if not may_hold(text):
        return []
    out = []
    for m in PATTERN.finditer(text):
        kind = m.lastgroup
        out.append((m.start(kind), m.end(kind), kind.removesuffix("2")))
    known = {w for a, b, kind in out if kind == "name" for w in words(text[a:b]) if len(w) > 1 and w[0].isupper()}
    return _with_mentions(text, out, known) if known else out


def _with_mentions(text: str, found: list[tuple[int, int, str]], known: set[str]) -> list[tuple[int, int, str]]:
    """``found`` and the places outside it where a known word of a name stands alone."""
    out, at = [], 0
    for m in CAPITAL.finditer(text):
        while at < len(found) and found[at][1] <= m.start():
            out.append(found[at])
            at += 1
        core = WORD.match(m[0])["core"]
        end = m.start() + len(core)
        if core in known and (at == len(found) or end <= found[at][0]):
            out.append((m.start(), end, "name"))
    return out + found[at:]


def _longer(kind: str, value: str, by: int) -> str:
    """A value of a longer format, for when all surrogates of its own are taken."""
    if kind in ("ip", "ip6", "birth"):
        return value
    return "a" * by + value if kind == "email" else value + ("a" if kind in ("name", "secret") else "0") * by


def _free(kind: str, value: str, key: bytes, taken: set[str]) -> str:
    """The first surrogate that is not taken, along the value's cycles."""
    for by in itertools.count():
        for turn in range(16 * by, 16 * by + 16):
            x, seen = _longer(kind, value, by), set()
            # All that is seen, but the first, is taken: the walk is no longer than that.
            while x not in seen:
                seen.add(x)
                x = surrogate(kind, x, key, turn)
                if x not in taken:
                    return x


def choose(kind: str, values: set[str], key: bytes) -> dict[str, str]:
    """Surrogates of a document's values of one kind: distinct, and none of them a value."""
    made = {v: surrogate(kind, v, key) for v in values}
    taken = set(values)
    again = []
    for v in sorted(values):
        if made[v] in taken:
            again.append(v)
        taken.add(made[v])
    for v in again:
        made[v] = _free(kind, v, key, taken)
        taken.add(made[v])
    return made


def replace_entities(text: str, key: bytes) -> tuple[str, list[tuple[int, int, str]]]:
    """The text with surrogates, and the entities found in the original."""
    found = entities(text)
    if not found:
        return text, []
    originals: dict[str, set[str]] = {}
    for a, b, kind in found:
        originals.setdefault(kind, set()).update(words(text[a:b]) if kind == "name" else (text[a:b],))
    chosen = {kind: choose(kind, values, key) for kind, values in originals.items()}
    out, at = [], 0
    for a, b, kind in found:
        made = chosen[kind]
        new = WORD.sub(lambda m, made=made: made[m["core"]] + m["rest"], text[a:b]) if kind == "name" else made[text[a:b]]
        out += [text[at:a], new]
        at = b
    return "".join(out) + text[at:], found


def _replacer(key: bytes):
    def replace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, counts = [], {k: [] for k in KINDS}
            for t in batch["text"].to_pylist():
                new, found = replace_entities(t, key) if t is not None else (None, [])
                texts.append(new)
                for k in KINDS:
                    counts[k].append(sum(kind == k for _, _, kind in found))
            rest = [c for c in batch.schema.names if c != "text"]
            yield pa.RecordBatch.from_arrays(
                [batch[c] for c in rest] + [pa.array(texts, pa.string())] + [pa.array(counts[k], pa.int32()) for k in KINDS], names=[*rest, "text", *(f"n_{k}" for k in KINDS)]
            )

    return replace


def anonymise(docs: DataFrame, key: bytes) -> DataFrame:
    """doc_id, text with surrogates, and the number of entities of each kind, of every document."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out = stage(rows, _replacer(key), "doc_id long, text string, " + ", ".join(f"n_{k} int" for k in KINDS))
    total = sum((F.col(f"n_{k}") for k in KINDS), F.lit(0))
    return out.select("doc_id", total.cast("long").alias("n_entities"), *(f"n_{k}" for k in KINDS), "text")


def anonymise_documents(docs: DataFrame, key: bytes) -> DataFrame:
    """``docs`` with surrogates in the texts; all other columns as they are."""
    columns = docs.columns
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name != "text")

    def replace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [t if t is None else replace_entities(t, key)[0] for t in batch["text"].to_pylist()]
            rest = [c for c in batch.schema.names if c != "text"]
            yield pa.RecordBatch.from_arrays([batch[c] for c in rest] + [pa.array(texts, pa.string())], names=[*rest, "text"])

    out = stage(docs, replace, (schema + ", " if schema else "") + "text string")
    return out.select(*(f"`{c}`" for c in columns))
