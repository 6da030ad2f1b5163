"""Surrogates for personal data: keyed, type-consistent replacements that keep script, gender and format.

Detected: e-mail addresses, phone, card and account numbers, IPv4 addresses, US social security numbers, IBANs, secrets
(keys, tokens, passwords), names after a title, and later mentions of such a name's parts in the same text.

Every entity is first brought to a canonical form, so that its spellings share one surrogate: e-mail addresses and names
without case, phone numbers as the national number, cards and IBANs without separators, a name as its parts. A surrogate
is then a keyed permutation of all canonical forms of one kind, made of one single cycle, so no entity is its own
surrogate, two entities never share one, and the same entity gets the same one in every document without shared state.
Cards and IBANs keep the validity of their check digits, addresses stay private or public, phone numbers keep country
and trunk prefixes. Name parts in the tables below go to names of the same table, hence of the same gender; all others
become syllables of their script (longer than any table lets through) that keep the gender-marking last letter; scripts
without syllables here stay in their Unicode block. ``clashes`` checks both directions over all entities of a table and
``pseudonymise`` raises if it finds one.

Defined cases: null texts stay null, empty texts empty; overlapping finds are resolved in the order of the types, then
from the left; what has no other member in its format (no letter and no digit to change) is not counted as replaced;
a bare run of digits is a card only with valid check digit and issuer; repeated rows get equal results; columns that
clash with the result's are replaced. Only surrogates and keyed digests are written to the work folder, never originals.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ._base import remembered, slices, texts_of, tidied, written

#: Letters that stand in for each other, by script, vowels first. Fixed values.
ALPHABETS = ("aeiouy", "bcdfghjklmnpqrstvwxz", "àáâäèéêëìíîïòóôöùúûü", "çñ", "аеиоуыэюя", "бвгджзклмнпрстфхцчшщ", "αεηιουω", "βγδζθκλμνξπρστφχψ")
#: First and last code points of scripts without an alphabet above; a letter stays in its range. Fixed values.
RANGES = ((0x561, 0x586), (0x5D0, 0x5EA), (0x627, 0x63A), (0x641, 0x64A), (0x905, 0x939), (0xE01, 0xE2E), (0x10D0, 0x10F0), (0x3042, 0x3082), (0x30A2, 0x30E2), (0x4E00, 0x9FA5), (0xAC00, 0xD7A3))
#: Titles that announce a name. Fixed values.
TITLES = ("Mr", "Mrs", "Ms", "Miss", "Dr", "Doctor", "Prof", "Professor", "Herr", "Frau", "Monsieur", "Madame", "Mademoiselle", "Mme", "Mlle", "Señor", "Señora", "Señorita", "Sr", "Sra", "Srta", "Господин", "Госпожа")
#: Names in use, by script and gender, and family names. Fixed values.
MALE = "john james robert william thomas charles george edward henry frank peter paul hans karl franz jürgen günter pierre jean jacques françois antoine carlos josé juan luis pedro jorge".split()
FEMALE = "mary anna elizabeth margaret susan dorothy ruth sarah emma laura maria ingrid ursula monika sabine claire jeanne marie françoise isabel carmen ana lucía pilar".split()
FAMILY = "smith jones taylor brown wilson evans thomson walker white edwards hughes green hall wood harris clarke müller schmidt schneider fischer weber wagner becker schulz hoffmann koch richter klein wolf schröder neumann martin bernard dubois durand moreau laurent simon michel lefebvre garcía rodríguez fernández lópez martínez sánchez pérez gómez".split()
MALE_CYRILLIC = "иван пётр сергей андрей дмитрий николай алексей михаил".split()
FEMALE_CYRILLIC = "анна мария ольга елена наталья татьяна ирина светлана".split()
FAMILY_CYRILLIC = "иванов петров сидоров кузнецов попов соколов лебедев козлов новиков морозов волков павлов".split()
FAMILY_HAN = "王 李 张 刘 陈 杨 黄 赵 吴 周 徐 孙 马 朱 胡 郭 何 高 林 罗".split()
#: (letters of names, onsets, vowels, what joins a last vowel) of the scripts whose unknown names become syllables. Fixed values.
SYLLABLES = {
    "latin": ("abcdefghijklmnopqrstuvwxyz", "b d f g k l m n p r s t v br dr gr kr pr tr st".split(), "aeiou", "ll"),
    "accented": ("abcdefghijklmnopqrstuvwxyzàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿßœšžłćčńřğıőű", "b d f g k l m n p r s t v br dr gr kr pr tr st".split(), "áéíóú", "ll"),
    "cyrillic": ("абвгдежзийклмнопрстуфхцчшщъыьэюяё", "б в г д з к л м н п р с т бр др ст".split(), "аеиоу", "лл"),
}
#: Lengths of country calling codes are 1 for these first digits, 2 for the listed codes and else 3. Fixed values.
CODE_OF_1, CODES_OF_2 = "17", "20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98".split()

_DIGITS, _HEX = "0123456789", "0123456789abcdef"
_CLASS = {c: x for x in (*ALPHABETS, *(a.upper() for a in ALPHABETS), _DIGITS) for c in x}
for _low, _high in RANGES:
    _CLASS |= dict.fromkeys(map(chr, range(_low, _high + 1)), (_low, _high))

EMAIL = re.compile(r"(?<![\w.+-])[\w][\w.%+\-]{0,63}@(?:[A-Za-z0-9\-]{1,63}\.)+[A-Za-z]{2,24}(?![\w])")
SECRET = re.compile(r"(?i)(?<![a-z])(?:token|secret|passwd|password|pwd|api[_-]?key|access[_-]?key|secret[_-]?key)[\"']?\s*[:=]\s*[\"']?([A-Za-z0-9/+_\-]{8,})")
KEYED = re.compile(r"\b(?:AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20,})\b")
_PREFIX = re.compile(r"AKIA|gh[pousr]_|sk-")
IBAN = re.compile(r"(?<![\w])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![\w])")
IPV4 = re.compile(r"(?<![\w.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?![\w]|\.\d)")
SSN = re.compile(r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])")
CARD = re.compile(r"(?<![\w])(?:\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{1,7}|\d{4}[ -]\d{6}[ -]\d{5}|\d{13,19})(?![\w])")
PHONE = re.compile(r"(?<![\w])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)[ .-]?|\d{2,4}[ .-])\d{3,4}[ .-]\d{3,4}(?:[ .-]\d{2,4})?(?![\w])|(?<![\w])\+\d{8,15}(?![\w])")
_CAPITAL = r"[^\W\d_a-zà-ÿа-яёα-ω][^\W\d_]*(?:['’][^\W\d_]+)*"
NAME = re.compile(rf"\b(?:{'|'.join(TITLES)})\.? ({_CAPITAL}(?:[ -]{_CAPITAL}){{0,2}})")
_LETTERS = re.compile(r"[^\W\d_]+")

#: (type, pattern, group, characters of which one must occur), in order of precedence.
KINDS = (("email", EMAIL, 0, "@"), ("secret", SECRET, 1, "=:"), ("secret", KEYED, 0, "AKIA gh sk-".split()), ("iban", IBAN, 0, _DIGITS), ("ipv4", IPV4, 0, "."), ("ssn", SSN, 0, "-"), ("card", CARD, 0, _DIGITS), ("phone", PHONE, 0, _DIGITS), ("name", NAME, 1, TITLES))
_ANY_DIGIT = re.compile(r"\d")
Span = tuple[int, int, str]


def _merged(old: list[Span], new: list[Span]) -> list[Span]:
    """Both sorted lists of disjoint spans, without those new ones that overlap an old one; one pass."""
    if not old or not new:
        return old or new
    out, i = [], 0
    for span in new:
        while i < len(old) and old[i][1] <= span[0]:
            out.append(old[i])
            i += 1
        if i == len(old) or old[i][0] >= span[1]:
            out.append(span)
    return out + old[i:]


def _is_card(text: str) -> bool:
    """Grouped digits are taken for a card as they are; a bare run needs a check digit and an issuer's first digit."""
    return not text.isdigit() or text[0] in "23456" and _luhn(text)


def detect(text: str) -> list[Span]:
    """Sorted, disjoint (start, end, type) of the entities."""
    out: list[Span] = []
    digits = _ANY_DIGIT.search(text) is not None
    for kind, pattern, group, marks in KINDS:
        if (marks is _DIGITS or kind in ("ssn", "ipv4")) and not digits or marks is not _DIGITS and not any(m in text for m in marks):
            continue
        found = [(*m.span(group), kind) for m in pattern.finditer(text) if kind != "card" or _is_card(m[0])]
        out = _merged(out, found)
    parts = {p.lower() for a, b, kind in out if kind == "name" for p in _LETTERS.findall(text[a:b]) if len(p) > 2}
    if parts:  # later mentions of a name's parts
        out = _merged(out, [(*m.span(), "name") for m in _LETTERS.finditer(text) if m[0][0].isupper() and m[0].lower() in parts])
    return out


def _luhn(digits: str) -> bool:
    total = sum(int(d) if i % 2 == 0 else sum(divmod(2 * int(d), 10)) for i, d in enumerate(reversed(digits)))
    return total % 10 == 0


# ---------------------------------------------------------------- the permutation


def _round(key: bytes, salt: bytes, i: int, x: int, width: int, modulus: int) -> int:
    data = x.to_bytes(width, "little")
    if width <= 56:
        mac = hashlib.blake2b(data, key=key, digest_size=width + 8, person=bytes([i]), salt=salt).digest()
    else:
        mac = hashlib.shake_256(key + salt + bytes([i]) + data).digest(width + 8)
    return int.from_bytes(mac, "little") % modulus


def _permuted(key: bytes, tweak: str, x: int, size: int) -> int:
    """The next of x on one cycle through all of range(size): a Feistel permutation, one step on, and back.

    A permutation of one cycle has no fixed point; where a caller walks on until a property holds, the walk stays a
    permutation of the numbers with that property.
    """
    if size < 2:
        return x
    a = 1 << (size.bit_length() + 1) // 2
    b = -(-size // a)
    width = (a.bit_length() + 7) // 8
    salt = hashlib.blake2b(tweak.encode(), digest_size=16).digest()

    def there(x: int) -> int:
        while True:
            left, right, m, n = x // b, x % b, a, b
            for i in range(8):
                left, right, m, n = right, (left + _round(key, salt, i, right, width, m)) % m, n, m
            x = left * b + right
            if x < size:
                return x

    def back(x: int) -> int:
        while True:
            left, right, m, n = x // b, x % b, a, b
            for i in range(7, -1, -1):
                left, right, m, n = (right - _round(key, salt, i, left, width, n)) % n, left, n, m
            x = left * b + right
            if x < size:
                return x

    return back((there(x) + 1) % size)


def _digits(key: bytes, tweak: str, text: str) -> str:
    """Other digits, as many; the first stays zero or stays above zero."""
    n, x = len(text), int(text)
    low = 0 if text[0] == "0" else 10 ** (n - 1)
    size = 10 ** (n - 1) if text[0] == "0" else 9 * 10 ** (n - 1)
    return str(low + _permuted(key, f"{tweak}:{n}:{low}", x - low, size)).zfill(n)


def _same_format(key: bytes, tweak: str, text: str, hexadecimal: bool = False, holds=None) -> str:
    """Other letters and digits of the same classes; 64 characters at a time, each part keyed by those before it."""
    out = []
    for at in range(0, len(text), 64):
        part = text[at : at + 64]
        places = [(i, k) for i, c in enumerate(part) if (k := _HEX if hexadecimal else _CLASS.get(c))]
        number, size, shape = 0, 1, []
        for i, kind in places:
            first, n = (kind[0], kind[1] - kind[0] + 1) if isinstance(kind, tuple) else (None, len(kind))
            number = number * n + (ord(part[i]) - first if first is not None else kind.index(part[i]))
            size *= n
            shape.append(f"{i}{kind[0]}")
        own = f"{tweak}:{''.join(c for c in part if c not in _CLASS)}:{','.join(shape)}:{hashlib.blake2b(text[:at].encode(), key=key, digest_size=8).hexdigest() if at else ''}"
        while True:
            number = rest = _permuted(key, own, number, size)
            new = list(part)
            for i, kind in reversed(places):
                first, n = (kind[0], kind[1] - kind[0] + 1) if isinstance(kind, tuple) else (None, len(kind))
                rest, k = divmod(rest, n)
                new[i] = chr(first + k) if first is not None else kind[k]
            if holds is None or holds("".join(new)) == holds(part):
                break
        out.append("".join(new))
    return "".join(out)


# ---------------------------------------------------------------- names


def _shapes() -> list[re.Pattern]:
    return [re.compile(f"(?:(?:{'|'.join(onsets)})[{vowels}])+(?:(?:{joint})[{vowels}aeiou]|[^{vowels}aeiou])") for _, onsets, vowels, joint in SYLLABLES.values()]


def _tables() -> list[list[str]]:
    """The tables without names that syllables could spell, so that both sorts of surrogates stay apart."""
    shapes, seen, out = _shapes(), set(), []
    for names in (MALE, FEMALE, FAMILY, MALE_CYRILLIC, FEMALE_CYRILLIC, FAMILY_CYRILLIC, FAMILY_HAN):
        out.append([n for n in names if n not in seen and not any(s.fullmatch(n) for s in shapes)])
        seen.update(names)
    return out


TABLES = _tables()
_PLACE = {name: (t, i) for t, names in enumerate(TABLES) for i, name in enumerate(names)}
_FEMALE_ENDING = re.compile("(?<=[оеё]в)а$|(?<=[иы]н)а$")


def _syllables(key: bytes, script: str, name: str) -> str:
    """Syllables for the numbered letters before the last one, two at least, and always more letters than the name has."""
    letters, onsets, vowels, joint = SYLLABLES[script]
    place = {c: i for i, c in enumerate(letters)}
    base = len(onsets) * len(vowels)
    x = 0
    for c in name[:-1]:
        x = x * len(letters) + place[c] + 1
    count, first = 2, 0
    while x >= first + base**count:
        first, count = first + base**count, count + 1
    x = _permuted(key, f"name:{script}:{count}:{name[-1]}", x - first, base**count)
    out = []
    for _ in range(count):
        x, k = divmod(x, base)
        out.append(onsets[k // len(vowels)] + vowels[k % len(vowels)])
    return "".join(out) + (joint if _is_vowel(name[-1]) else "") + name[-1]


def _is_vowel(c: str) -> bool:
    return c in "aeiou" or any(c in vowels for _, _, vowels, _ in SYLLABLES.values())


def name_part(part: str, key: bytes) -> str:
    """The surrogate of a part in lower case; a Cyrillic family name keeps its female ending."""
    if part in _PLACE:
        t, i = _PLACE[part]
        return TABLES[t][_permuted(key, f"names:{t}", i, len(TABLES[t]))]
    if (ending := _FEMALE_ENDING.search(part)) and len(part) > 4:
        stem = part[: ending.start()]
        if stem in _PLACE:
            return name_part(stem, key) + ending[0]
    if len(part) > 1:
        for script, (letters, *_rest) in SYLLABLES.items():
            if all(c in letters for c in part):
                return _syllables(key, script, part)
        fixed = part[-1] if _CLASS.get(part[-1]) and not isinstance(_CLASS[part[-1]], tuple) else ""
        body = part[: len(part) - len(fixed)]
        new = _same_format(key, f"name:{fixed}:{len(body)}", body) + fixed
        if new != part:
            return new
    new = _same_format(key, "name:whole", part, holds=lambda s: s in _PLACE)
    return new


# ---------------------------------------------------------------- entities


def _octets(text: str) -> int:
    return int.from_bytes(bytes(map(int, text.split("."))), "big")


#: Networks whose addresses stay among themselves, as (first, size): private, loopback, this and broadcast, multicast, reserved.
NETWORKS = (((0x0A000000, 1 << 24), (0xAC100000, 1 << 20), (0xC0A80000, 1 << 16)), ((0x7F000000, 1 << 24),), ((0, 1 << 24), (0xFF000000, 1 << 24)), ((0xE0000000, 1 << 28),), ((0xF0000000, (1 << 28) - (1 << 24)),))


def _network(x: int) -> int:
    return next((k for k, ranges in enumerate(NETWORKS) if any(a <= x < a + n for a, n in ranges)), len(NETWORKS))


def _address(x: int, key: bytes) -> int:
    k = _network(x)
    if k < len(NETWORKS):
        before, size = 0, sum(n for _, n in NETWORKS[k])
        for a, n in NETWORKS[k]:
            if a <= x < a + n:
                x = _permuted(key, f"ipv4:{k}", before + x - a, size)
                break
            before += n
        for a, n in NETWORKS[k]:
            if x < n:
                return a + x
            x -= n
    while _network(x := _permuted(key, "ipv4", x, 1 << 32)) < len(NETWORKS):
        pass
    return x


def _national(text: str) -> int:
    """Where the national number starts among the digits of a phone number."""
    digits = re.sub(r"\D", "", text)
    at = 0
    if text.startswith("+") or digits.startswith("00") and len(digits) > 10:
        at = 0 if text.startswith("+") else 2
        return at + (1 if digits[at] in CODE_OF_1 else 2 if digits[at : at + 2] in CODES_OF_2 else 3)
    return int(digits[0] == "0" or len(digits) == 11 and digits[0] == "1")


def _checked_iban(body: str, country: str) -> int:
    return 98 - int("".join(str(int(c, 36)) for c in body + country + "00")) % 97


def canonical(kind: str, text: str) -> str:
    """What all spellings of an entity share."""
    if kind in ("email", "name"):
        return text.lower()
    if kind in ("card", "iban"):
        return re.sub(r"[ -]", "", text)
    if kind == "phone":
        return re.sub(r"\D", "", text)[_national(text) :]
    return text


def _valid_ssn(text: str) -> bool:
    area, group, serial = text.split("-")
    return area not in ("000", "666") and area[0] != "9" and group != "00" and serial != "0000"


def counterpart(kind: str, plain: str, key: bytes) -> str:
    """The surrogate of a canonical form (of a name: of one part)."""
    if kind == "email":
        local, domain = plain.rsplit("@", 1)
        host, top = domain.rsplit(".", 1)
        return f"{_same_format(key, 'local', local)}@{_same_format(key, f'host:{top}', host)}.{top}"
    if kind == "phone":
        return _digits(key, kind, plain)
    if kind == "ipv4":
        return ".".join(map(str, _address(_octets(plain), key).to_bytes(4, "big")))
    if kind == "ssn":
        return _same_format(key, kind, plain, holds=_valid_ssn)
    if kind == "card":
        right = lambda body: next(d for d in _DIGITS if _luhn(body + d))
        off = int(plain[-1]) - int(right(plain[:-1]))
        body = plain[0] + str(_permuted(key, f"card:{len(plain)}:{plain[0]}", int(plain[1:-1]), 10 ** (len(plain) - 2))).zfill(len(plain) - 2)
        return body + str((int(right(body)) + off) % 10)
    if kind == "iban":
        off = int(plain[2:4]) - _checked_iban(plain[4:], plain[:2])
        body = _same_format(key, f"iban:{plain[:2]}", plain[4:])
        return f"{plain[:2]}{(_checked_iban(body, plain[:2]) + off) % 100:02d}{body}"
    if kind == "secret":
        lead = m[0] if (m := _PREFIX.match(plain)) else ""
        body = plain[len(lead) :]
        is_hex = lambda s: all(c in _HEX for c in s)
        hexadecimal = len(body) >= 16 and is_hex(body)
        return lead + _same_format(key, f"secret:{lead}:{len(body)}:{hexadecimal}", body, hexadecimal, None if hexadecimal or len(body) > 64 else is_hex)
    return name_part(plain, key)


def _cased(old: str, new: str) -> str:
    """The new name written as the old one."""
    if len(old) > 1 and old.isupper():
        return new.upper()
    return new[:1].upper() + new[1:] if old[:1].isupper() else new


def _laid_out(old: str, chars: str) -> str:
    """``chars`` in place of the last letters and digits of ``old``; separators and what stands before stay."""
    out, k = list(old), len(chars)
    for i in range(len(old) - 1, -1, -1):
        if k and old[i].isalnum():
            k -= 1
            out[i] = chars[k]
    return "".join(out)


@remembered(100_000)
def _entities(kind: str, text: str, key: bytes) -> tuple[str, tuple[tuple[str, str], ...]]:
    """(surrogate as written, ((canonical form, its surrogate), ...)); without pairs if nothing could be changed."""
    if kind == "name":
        pairs = {p: name_part(p.lower(), key) for p in _LETTERS.findall(text)}
        new = _LETTERS.sub(lambda m: _cased(m[0], pairs[m[0]]), text)
        return new, tuple((p.lower(), s) for p, s in pairs.items() if p.lower() != s)
    plain = canonical(kind, text)
    other = counterpart(kind, plain, key)
    if kind == "email":
        new = "".join(c.upper() if o.isupper() and len(c.upper()) == 1 else c for o, c in zip(text, other)) if len(text) == len(other) else other
    else:
        new = _laid_out(text, other) if kind in ("phone", "card", "iban") else other
    return new, ((plain, other),) if plain != other else ()


def surrogate(kind: str, text: str, key: bytes) -> str:
    """The replacement of an entity, in the format of ``text``."""
    return _entities(kind, text, key)[0]


def replace(text: str, key: bytes) -> tuple[str, list[tuple[str, str, str]]]:
    """The text with surrogates, and (type, canonical form, its surrogate) of its entities; of a name, of each part."""
    found, out, at = [], [], 0
    for a, b, kind in detect(text):
        new, pairs = _entities(kind, text[a:b], key)
        out += [text[at:a], new]
        found += [(kind, *pair) for pair in pairs]
        at = b
    return "".join([*out, text[at:]]), found


def scan(docs: DataFrame, key: str, keep: list[str]) -> DataFrame:
    """Columns ``keep`` with text (surrogates in place), n_entities and entities (type, digest of the canonical form, its surrogate)."""
    secret = hashlib.blake2b(key.encode(), digest_size=32).digest()
    left = [c for c in keep if c not in ("text", "n_entities", "entities")]
    kind = pa.list_(pa.struct([("kind", pa.string()), ("original_digest", pa.string()), ("surrogate", pa.string())]))

    def run(batches):
        for batch in (part for whole in batches for part in slices(whole)):
            texts, entities = [], []
            for text in texts_of(batch).to_pylist():
                new, found = replace(text, secret) if text else (text, [])
                texts.append(new)
                entities.append([{"kind": k, "original_digest": hashlib.blake2b(o.encode(), key=secret, digest_size=12).hexdigest(), "surrogate": s} for k, o, s in found])
            yield pa.RecordBatch.from_arrays([batch[c] for c in left] + [pa.array(texts, pa.string()), pa.array(list(map(len, entities)), pa.int32()), pa.array(entities, kind)], names=[*left, "text", "n_entities", "entities"])

    entity = T.StructType([T.StructField(k, T.StringType()) for k in ("kind", "original_digest", "surrogate")])
    schema = docs.select(*left).schema.add("text", "string").add("n_entities", "integer").add("entities", T.ArrayType(entity))
    return docs.select(*dict.fromkeys([*left, "text"])).mapInArrow(tidied(run), schema)


def clashes(scanned: DataFrame) -> DataFrame:
    """(kind, entity, others) over the whole table: surrogates of more than one entity, and entities of more than one surrogate."""
    each = scanned.select(F.explode("entities").alias("e")).select("e.*").distinct()
    ends = each.select("kind", F.explode(F.array(F.concat(F.lit("surrogate "), "surrogate"), F.concat(F.lit("original "), "original_digest"))).alias("entity"))
    return ends.groupBy("kind", "entity").agg(F.count("*").alias("others")).where("others > 1")


def pseudonymise(docs: DataFrame, key: str) -> DataFrame:
    """docs with surrogates in text (and n_chars to match); raises if two entities share a surrogate or one has two."""
    columns = docs.columns
    others = {f"_{i}": c for i, c in enumerate(columns) if c != "text"}  # names that cannot clash with the scan's
    out = written(scan(docs.select("text", *[F.col(c).alias(a) for a, c in others.items()]), key, list(others)), "surrogates")
    if not clashes(out).isEmpty():
        raise ValueError("two entities share a surrogate")
    place = {c: a for a, c in others.items()}

    def column(c: str):
        if c == "text":
            return F.col("text")
        old = F.col(place[c])
        return F.when(F.col("n_entities") > 0, F.length("text").cast(docs.schema[c].dataType)).otherwise(old).alias(c) if c == "n_chars" else old.alias(c)

    return out.select(*map(column, columns))
