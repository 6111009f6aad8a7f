"""PII surrogates: detected entities get keyed replacements of the same type and format.

An entity is a format (which alphabet each of its places draws from) and a number (its digits over these alphabets).
The key comes from the session (KEY_SETTING), never from the source. A keyed permutation of that number range, made of Feistel rounds with cycle walking, gives the replacement. So one
original always has one surrogate, in all documents and runs with the same key (coreference), two originals of one
format never share one (distinctness), no original stays as it is, and length, case, script, separators, country code,
card issuer digit, Luhn and IBAN validity, address class, top-level domain and the mail domain's identity are kept. Names after
a title keep the title, their script, vowel pattern and last letter, which carries gender in the languages at hand; other
mentions of their words in the same document are replaced alike.
``rekeyed`` checks the pairs of the whole corpus before any text is changed: where a surrogate stands for two originals,
one of them gets another. ``collisions`` lists what is left in rewritten rows.

Cases. Null text stays null; a text without entities is returned byte for byte; overlapping matches: the earliest,
then the longest rule wins; repeated rows get equal results; empty table: empty result. Columns other than doc_id and
text pass through the pipeline stage untouched.
"""

from __future__ import annotations

import hashlib
import hmac
import random
import secrets
import unicodedata
from bisect import bisect_left
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trailcube.llm.common import Scratch, arrow_rows, table, tidy, with_text
from trailcube.llm.textscan import text_buffers

#: The session setting that holds the key of the corpus; without it every run draws a key of its own.
KEY_SETTING = "spark.trailcube.pii.key"
ROUNDS = 8
SMALL = 4096
#: Entities that may be made anew after the collision check (the formats leave none but by accident), and how often.
MOST_REKEYED, REKEYINGS = 100_000, 20

DIGITS, LOWER, UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
HEX = "0123456789abcdef"

# Titles that announce a name, and vowels by script.
TITLES = "Mrs|Mr|Ms|Dr|Miss|Herr|Frau|Monsieur|Madame|Mme|Señora|Señor|Sra|Sr|Г-н|Г-жа|Κύριος|Κυρία"
VOWELS = {"latin": "aeiou", "cyrillic": "аеиоуыэюя", "greek": "αεηιουω"}
CONSONANTS = {"latin": "bcdfghjklmnpqrstvwxyz", "cyrillic": "бвгджзклмнпрстфхцчшщ", "greek": "βγδζθκλμνξπρστφχψ"}

# A name after titles: words with capitals (hyphens, apostrophes, inner capitals), initials and particles between them.
GAP = r"[^\S\n]{1,3}(?:\n[^\S\n]{0,3})?|\n[^\S\n]{0,3}"
GAP = rf"(?:{GAP})"
PIECE = r"(?:(?!['’]s(?!\w))['’‐‑-]\p{L}[\p{L}\p{M}]*)"
WORD = rf"(?!(?:{TITLES})(?!\w))\p{{Lu}}[\p{{L}}\p{{M}}]*+{PIECE}*+(?!\w)"
PARTICLES = "van|von|vom|der|den|dem|des|de|del|della|di|da|das|do|dos|du|la|las|los|le|zu|zur|bin|ibn|al|el|ter|ten|af|av|y|e|i"
FRONT = rf"(?:(?:(?:{PARTICLES}){GAP}){{0,3}}(?:(?:d|l|al|el)['’-])?)"
NAME = rf"{FRONT}(?:\p{{Lu}}\.{GAP}?){{0,3}}{WORD}(?:{GAP}(?:\p{{Lu}}\.{GAP}?){{0,3}}{FRONT}{WORD}){{0,4}}"

RULES: list[tuple[str, str]] = [
    ("email", r"(?<![\w.+-])[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?\.)+[A-Za-z]{2,}(?![\w-])"),
    ("key", r"(?<![A-Za-z0-9])(?:AKIA|ASIA)[A-Z0-9]{16}(?![A-Za-z0-9])"),
    ("secret", r"(?i:(?<![A-Za-z])(?:token|password|passwd|secret|api_?key)\s{0,2}[=:]\s{0,2}[\"']?)\K[A-Za-z0-9_/+-]{8,}"),
    ("card", r"(?<![\w.+-])[3-6]\d{3}(?:[ -]?\d{4}){2}[ -]?\d{3,4}(?![\w-]|\.\d)"),
    ("ip", r"(?<![\w.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?![\w]|\.\d)"),
    ("phone", r"(?<![\w+])\+1[ .-]?(?:\(\d{3}\)|\d{3})[ .-]?\d{3}[ .-]?\d{4}(?!\w)|(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{2,4}\)|\d{2,4})(?:[ .-]?\d{2,4}){2,4}(?!\w)|(?<![\w+.-])(?:\(\d{3}\) ?|\d{3}[-.])\d{3}[-.]\d{4}(?!\w)"),
    ("ssn", r"(?<![\w-])(?!000|666|9)\d{3}-(?!00)\d{2}-(?!0000)\d{4}(?![\w-])"),
    ("iban", r"(?<!\w)[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?!\w)"),
    ("name", rf"(?<!\w)(?:(?:{TITLES})(?!\w)\.?{GAP})++\K{NAME}"),
]
FIND = regex.compile("|".join(f"(?P<{kind}{k}>{rule})" for k, (kind, rule) in enumerate(RULES)))


def _prf(key: bytes, tweak: bytes, round_no: int, half: int, bits: int) -> int:
    raw = hmac.digest(key, tweak + b"|%d|%d" % (round_no, half), hashlib.sha256)
    return int.from_bytes(raw, "big") & ((1 << bits) - 1)


def _feistel(x: int, n: int, key: bytes, tweak: bytes) -> int:
    """A keyed permutation of range(n): rounds over an even number of bits, walked until the value is in range."""
    bits = max(1, -(-(n - 1).bit_length() // 2))
    mask = (1 << bits) - 1
    while True:
        a, b = x >> bits, x & mask
        for r in range(ROUNDS):
            a, b = b, a ^ _prf(key, tweak, r, b, bits)
        x = a << bits | b
        if x < n:
            return x


def _cycle(n: int, key: bytes, tweak: bytes) -> list[int]:
    """A keyed permutation of a small range in one cycle, so without fixed points."""
    rnd = random.Random(hmac.digest(key, tweak, hashlib.sha256))
    out = list(range(n))
    for k in range(n - 1, 0, -1):
        j = rnd.randrange(k)
        out[k], out[j] = out[j], out[k]
    return out


def permute(x: int, n: int, key: bytes, tweak: bytes) -> int:
    """A keyed permutation of range(n) without fixed points (n >= 2). Where the Feistel permutation has a run s..e of
    fixed points, the run and its successor y are turned into a cycle."""
    if n <= SMALL:
        return _cycle(n, key, tweak)[x]
    f = lambda v: _feistel(v, n, key, tweak)
    if f(x) == x:
        nxt = (x + 1) % n
        return nxt if f(nxt) == nxt else f(nxt)
    first = (x - 1) % n
    if f(first) != first:
        return f(x)
    while f((first - 1) % n) == (first - 1) % n:
        first = (first - 1) % n
    return first


def replace_places(text: str, alphabets: list[str | None], key: bytes, tweak: str) -> str:
    """Permute the places that have an alphabet; the others are literal. The alphabets are part of the tweak's range,
    so texts of different formats never meet."""
    n, x = 1, 0
    for ch, alphabet in zip(text, alphabets, strict=True):
        if alphabet:
            n, x = n * len(alphabet), x * len(alphabet) + alphabet.index(ch)
    if n < 2:
        return text
    literal = "".join("\0" if a else ch for ch, a in zip(text, alphabets, strict=True))
    y = permute(x, n, key, f"{tweak}|{n}|{literal}".encode())
    out = []
    for ch, alphabet in zip(reversed(text), reversed(alphabets), strict=True):
        if alphabet:
            y, d = divmod(y, len(alphabet))
            out.append(alphabet[d])
        else:
            out.append(ch)
    return "".join(reversed(out))


def _digits(ch: str) -> str | None:
    """The ten digits of the character's script, None for what is no digit."""
    if ch in DIGITS:
        return DIGITS
    zero = ord(ch) - unicodedata.decimal(ch, ord(ch))
    return "".join(map(chr, range(zero, zero + 10))) if zero else None


def _plain(ch: str) -> str | None:
    return _digits(ch) or _letter(ch)


def _letter(ch: str) -> str | None:
    return LOWER if ch in LOWER else UPPER if ch in UPPER else None


def _cased(text: str, key: bytes, tweak: str) -> str:
    """Texts that differ in case only get surrogates that differ in the same places only."""
    low = text.lower()
    new = replace_places(low, [_plain(c) for c in low], key, tweak)
    return "".join(n.upper() if c.isupper() else n for n, c in zip(new, text, strict=True))


def _email(text: str, key: bytes) -> str:
    """ASCII by its rule; the top-level domain stays."""
    local, _, domain = text.partition("@")
    labels, _, top = domain.rpartition(".")
    return f"{_cased(local, key, 'local@' + domain.lower())}@{_cased(labels, key, 'domain')}.{top}"


def _luhn_digit(digits: str) -> int:
    total = sum(sum(divmod(int(d) * (2 if k % 2 == 0 else 1), 10)) for k, d in enumerate(reversed(digits)))
    return -total % 10


def _card(text: str, key: bytes) -> str:
    """Issuer digit and the distance of the last digit from the Luhn digit stay."""
    places = [k for k, c in enumerate(text) if c in DIGITS]
    digits = "".join(text[k] for k in places)
    off = (int(digits[-1]) - _luhn_digit(digits[:-1])) % 10
    body = replace_places(digits[:-1], [None, *[DIGITS] * (len(digits) - 2)], key, f"card{off}")
    new = iter(body + str((_luhn_digit(body) + off) % 10))
    return "".join(next(new) if c in DIGITS else c for c in text)


PUBLIC = [k for k in range(1, 224) if k not in (10, 100, 127, 169, 172, 192, 198, 203)]


def _ip(text: str, key: bytes) -> str:
    a, b, c, d = map(int, text.split("."))
    rest, span = b << 16 | c << 8 | d, 1 << 24
    if a in PUBLIC:
        y = permute(PUBLIC.index(a) * span + rest, len(PUBLIC) * span, key, b"ip")
        a, rest = PUBLIC[y // span], y % span
    else:
        rest = permute(rest, span, key, b"ip|%d" % a)
    new = f"{a}.{rest >> 16}.{rest >> 8 & 255}.{rest & 255}"
    return new if text.isascii() else new.translate(str.maketrans(DIGITS, _digits(text[0])))


#: Country codes; a group of up to three digits after the plus is taken as the code.
CODE = regex.compile(r"\+(?:\d{1,3}(?!\d)|1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|\d{3})")


def _spread(text: str, first: int, digits: str) -> str:
    """The digits in the places of the text's digits from ``first`` on, each in the script that is there."""
    new = iter(digits)
    return "".join((_digits(c) or "")[int(next(new))] if k >= first and c.isdecimal() else c for k, c in enumerate(text))


def _phone(text: str, key: bytes) -> str:
    """Country code and layout stay. The number is what its digits say, however they are grouped, so one number has one
    surrogate in all layouts, with or without the code of its country (+1, whose numbers are also written plainly). The first digit
    after the code, and for +1 that of the exchange, stays on its side of 0..1 and 2..9: formats are then disjoint."""
    code = CODE.match(text)
    local = code.end() if code else 0
    number = "".join(str(unicodedata.decimal(c)) for c in text[local:] if c.isdecimal())
    country = code.group() if code else "+1"
    heads = (0, 3) if country == "+1" and len(number) == 10 else (0,)
    places = [("01" if d in "01" else DIGITS[2:]) if k in heads else DIGITS for k, d in enumerate(number)]
    return _spread(text, local, replace_places(number, places, key, "phone" + country))


def _secret(text: str, key: bytes) -> str:
    """Hexadecimal secrets stay hexadecimal and others stay others (walked until they are), so the two never meet."""
    if all(c in HEX for c in text):
        return replace_places(text, [HEX] * len(text), key, "hex")
    while True:
        text = replace_places(text, [_plain(c) for c in text], key, "secret")
        if not all(c in HEX for c in text):
            return text


def _small(ch: str) -> str:
    low = ch.lower()
    return low if len(low) == 1 and low.upper() == ch else ch


@lru_cache(1 << 12)
def _letters(ch: str) -> str | None:
    """The letters that may stand for a lower-case one: of its script and of its sort, vowels or consonants where these
    are known; others (accented letters, further scripts) of those outside of the known sets."""
    known = next((s[script] for s in (VOWELS, CONSONANTS) for script in s if ch in s[script]), None)
    return known or (_others(unicodedata.name(ch, "").split(" ")[0]) if ch in _others(unicodedata.name(ch, "").split(" ")[0]) else None)


@lru_cache(1 << 8)
def _others(script: str) -> str:
    known = {c for s in (VOWELS, CONSONANTS) for v in s.values() for c in v}
    return "".join(c for c in map(chr, range(128, 0x20000)) if c.islower() and c not in known and len(c.upper()) == 1 and _small(c.upper()) == c and unicodedata.name(c, "").split(" ")[0] == script)


@lru_cache(1 << 14)
def _name_piece(piece: str, key: bytes) -> str:
    low = "".join(map(_small, piece))
    known = [next((s[script] for s in (VOWELS, CONSONANTS) for script in s if ch in s[script]), None) for ch in low]
    places = [*known[:-1], None]
    if not any(places):  # nothing else can change
        places = [_letters(ch) for ch in low]
    new = replace_places(low, places, key, "name")
    return "".join(n if w == l else n.upper() for n, w, l in zip(new, piece, low, strict=True))


PIECES = regex.compile(r"[\p{L}\p{M}]+")
LINKS = frozenset(PARTICLES.split("|")) | {"d", "l"}


def _name(text: str, key: bytes) -> str:
    """Each run of letters by itself: vowels for vowels, consonants for consonants of the same script; case, last letter,
    hyphens, apostrophes and particles stay."""
    return PIECES.sub(lambda m: m.group() if m.group() in LINKS else _name_piece(m.group(), key), text)


def _key_id(text: str, key: bytes) -> str:
    return replace_places(text, [None] * 4 + [UPPER + DIGITS] * (len(text) - 4), key, "key")


def _number(text: str, key: bytes) -> str:
    return replace_places(text, [_plain(c) for c in text], key, "number")


def _iban_check(country: str, account: str) -> int:
    return 98 - int("".join(str(int(c, 36)) for c in account + country + "00")) % 97


def _iban(text: str, key: bytes) -> str:
    """Country and layout stay, and so does the distance of the check digits from the right ones: valid stays valid."""
    bare = text.replace(" ", "")
    country, account = bare[:2], bare[4:]
    off = (int(bare[2:4]) - _iban_check(country, account)) % 100
    account = replace_places(account, [_plain(c) for c in account], key, f"iban{country}{off}")
    new = iter(f"{country}{(_iban_check(country, account) + off) % 100:02d}{account}")
    return "".join(c if c == " " else next(new) for c in text)


MAKE: dict[str, Callable[[str, bytes], str]] = {"email": _email, "key": _key_id, "secret": _secret, "card": _card, "ip": _ip, "phone": _phone, "ssn": _number, "iban": _iban, "name": _name}


#: Entities whose surrogates are made with another key: (kind, original) to surrogate.
Exceptions = dict[tuple[str, str], str]


def surrogate(kind: str, text: str, key: bytes, instead: Exceptions | None = None) -> str:
    if instead and kind == "name":
        return PIECES.sub(lambda m: instead.get((kind, m.group())) or MAKE[kind](m.group(), key), text)
    return instead and instead.get((kind, text)) or MAKE[kind](text, key)


def units(kind: str, old: str, new: str) -> list[tuple[str, str, str]]:
    """What an entity's surrogate is made of: names are coded by runs of letters, so that parts of a name agree."""
    pairs = zip(PIECES.findall(old), PIECES.findall(new), strict=True) if kind == "name" else [(old, new)]
    return [(kind, a, b) for a, b in pairs if kind != "name" or a not in LINKS]


def mentions(text: str, names: list[str]) -> Iterator[tuple[int, int]]:
    """Where words of the names, and their parts of two letters or more, stand elsewhere in the same document."""
    words = {w for name in names for w in regex.split(r"[\s.]+", name) if len(w) > 1 and w not in LINKS}
    words |= {p for w in words for p in PIECES.findall(w) if len(p) > 1 and p not in LINKS}
    if words:
        for m in regex.finditer(r"(?<!\w)\L<words>(?!\w)", text, words=words):
            yield m.start(), m.end()


def rewrite(text: str, key: bytes, instead: Exceptions | None = None) -> tuple[str, list[tuple[str, int, str, str]]]:
    """The text with surrogates, and (kind, start, original, surrogate) of each entity."""
    spans = [(m.start(), m.end(), m.lastgroup.rstrip("0123456789")) for m in FIND.finditer(text)]
    names = [text[a:b] for a, b, kind in spans if kind == "name"]
    if names:
        starts = [a for a, _, _ in spans]
        for a, b in mentions(text, names):
            k = bisect_left(starts, b)
            if not k or spans[k - 1][1] <= a:
                spans.append((a, b, "name"))
        spans.sort()
    out, found, at = [], [], 0
    for a, b, kind in spans:
        new = surrogate(kind, text[a:b], key, instead)
        found.append((kind, a, text[a:b], new))
        out += [text[at:a], new]
        at = b
    return ("".join(out) + text[at:], found) if found else (text, found)


TITLE = regex.compile(rf"(?:{TITLES})\.?(?:[\s\x1c-\x1f]|[\xc2\xe1-\xe3])".encode("utf-8"))
TITLE_STARTS = sorted({t.encode()[:2] for t in TITLES.split("|")})
#: Decimal digits beyond ASCII as bytes: the rules' \d takes them too.
WIDE_DIGITS = {chr(c).encode() for c in range(128, 0x20000) if chr(c).isdecimal()}
WIDE_STARTS = sorted({d[0] for d in WIDE_DIGITS})


def suspects(raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Documents that can hold an entity: every rule needs a digit, an @, = or :, the start of an AWS key id, or a title.
    A superset: what stands before a title or a key id is left to the rules."""
    mark = ((raw >= 48) & (raw <= 58)) | (raw == 64) | (raw == 61)
    data = raw.tobytes()
    starts = np.zeros(256, bool)
    starts[WIDE_STARTS] = True
    mark[[k for k in np.flatnonzero(starts[raw]).tolist() if data[k : k + 2] in WIDE_DIGITS or data[k : k + 3] in WIDE_DIGITS or data[k : k + 4] in WIDE_DIGITS]] = True
    pairs = np.zeros(1 << 16, bool)
    pairs[[t[0] << 8 | t[1] for t in TITLE_STARTS]] = True
    starts[:] = False
    starts[[t[0] for t in TITLE_STARTS]] = True
    at = np.flatnonzero(starts[raw[:-1]])
    at = at[pairs[raw[at].astype(np.int64) << 8 | raw[at + 1]]]
    mark[[k for k in at.tolist() if TITLE.match(data, k)]] = True
    at = np.flatnonzero(raw[:-3] == 65)
    at = at[(raw[at + 3] == 65) & (raw[at + 2] == 73)]
    mark[[k for k in at.tolist() if data[k : k + 4] in (b"AKIA", b"ASIA")]] = True
    hits = np.concatenate(([0], np.cumsum(mark)))
    return hits[offsets[1:]] > hits[offsets[:-1]]


def surrogate_pairs(docs: DataFrame, key: bytes) -> DataFrame:
    """The distinct (kind, original, surrogate) of all documents, by units."""
    import pyarrow as pa

    names = ["kind", "original", "surrogate"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(0)
            pairs: set[tuple[str, str, str]] = set()
            for k in np.flatnonzero(suspects(*text_buffers(column))).tolist():
                pairs |= {unit for kind, _, old, new in rewrite(column[k].as_py(), key)[1] for unit in units(kind, old, new)}
            yield pa.RecordBatch.from_arrays([pa.array([p[j] for p in pairs], pa.string()) for j in range(3)], names=names)

    arrow_rows(docs.sparkSession)
    return docs.select("text").mapInArrow(tidy(run), "kind string, original string, surrogate string").distinct()


def rekeyed(docs: DataFrame, key: bytes, make: Callable[[str, str, bytes], str] = surrogate) -> Exceptions:
    """The collision check of a corpus, and its mending: wherever one surrogate stands for several originals, all but the
    least of them get surrogates of further keys until none is taken; likewise an original that stands for itself."""
    spark = docs.sparkSession
    pairs = Scratch(spark, "pii").put(surrogate_pairs(docs, key), "pairs")
    return mend(pairs, key, make)


def mend(pairs: DataFrame, key: bytes, make: Callable[[str, str, bytes], str] = surrogate) -> Exceptions:
    shared = pairs.groupBy("kind", "surrogate").agg(F.count("*").alias("n"), F.min("original").alias("first"), F.max(F.col("original") == F.col("surrogate")).alias("same")).filter("n > 1 or same")
    losers = pairs.join(shared, ["kind", "surrogate"]).filter("original <> first or original = surrogate").select("kind", "original")
    losers = losers.filter(F.col("original").rlike(r"[\p{L}\p{N}]"))  # a secret of dashes has nothing to replace
    left = sorted((r.kind, r.original) for r in losers.limit(MOST_REKEYED + 1).collect())
    if len(left) > MOST_REKEYED:
        raise ValueError(f"more than {MOST_REKEYED} surrogates collide: the key or a format is broken")
    done: Exceptions = {}
    for k in range(1, REKEYINGS + 1):
        if not left:
            return done
        fresh = {e: make(*e, hmac.digest(key, b"again|%d" % k, hashlib.sha256)) for e in left}
        asked = pairs.sparkSession.createDataFrame([(kind, new) for (kind, _), new in fresh.items()], "kind string, surrogate string").distinct()
        taken = {(r.kind, r.surrogate) for r in pairs.join(F.broadcast(asked), ["kind", "surrogate"], "left_semi").select("kind", "surrogate").distinct().collect()}
        taken |= {(kind, new) for (kind, _), new in done.items()}
        for (kind, old), new in fresh.items():
            if new != old and (kind, new) not in taken:
                done[kind, old] = new
                taken.add((kind, new))
        left = [e for e in left if e not in done]
    raise ValueError(f"{len(left)} entities have no surrogate of their own, the first of kind {left[0][0]}")


def surrogates(docs: DataFrame, key: bytes, instead: Exceptions | None = None) -> DataFrame:
    """Rows (doc_id, text, n_entities, entities: array of (kind, start, original, surrogate))."""
    import pyarrow as pa

    item = pa.struct([("kind", pa.string()), ("start", pa.int32()), ("original", pa.string()), ("surrogate", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(1)
            raw, offsets = text_buffers(column)
            maybe = suspects(raw, offsets)
            texts: list[str | None] = column.to_pylist()
            found: list[list[tuple]] = [[] for _ in texts]
            for k in np.flatnonzero(maybe).tolist():
                texts[k], found[k] = rewrite(texts[k], key, instead)
            entities = pa.array([[dict(zip(("kind", "start", "original", "surrogate"), e, strict=True)) for e in f] for f in found], pa.list_(item))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string()), pa.array([len(f) for f in found], pa.int64()), entities], names=["doc_id", "text", "n_entities", "entities"])

    arrow_rows(docs.sparkSession)
    schema = "doc_id long, text string, n_entities long, entities array<struct<kind: string, start: int, original: string, surrogate: string>>"
    return docs.select("doc_id", "text").mapInArrow(tidy(run), schema)


def corpus_key(spark: SparkSession) -> bytes:
    """The key that the session holds, or a new one that nobody knows: surrogates then agree inside this run only."""
    held = spark.conf.get(KEY_SETTING, None)
    return held.encode() if held else secrets.token_bytes(32)


def replace_entities(docs: DataFrame, key: bytes) -> DataFrame:
    """The documents with all their columns and surrogates in their texts, checked for collisions first."""
    instead = rekeyed(docs, key)

    def change(column):
        import pyarrow as pa

        raw, offsets = text_buffers(column)
        texts = column.to_pylist()
        for k in np.flatnonzero(suspects(raw, offsets)).tolist():
            texts[k] = rewrite(texts[k], key, instead)[0]
        return None, pa.array(texts, pa.string())

    return with_text(docs, change)


def collisions(rewritten: DataFrame) -> DataFrame:
    """(kind, surrogate, n_originals) wherever one surrogate stands for two or more originals, or for itself."""
    pairs = rewritten.select(F.explode("entities").alias("e")).select("e.kind", "e.original", "e.surrogate").distinct()
    several = pairs.groupBy("kind", "surrogate").agg(F.count("*").alias("n_originals"), F.max(F.col("original") == F.col("surrogate")).alias("same"))
    return several.filter("n_originals > 1 or same").select("kind", "surrogate", "n_originals")


def op3_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, key = table(spark, sf_dir, "documents"), corpus_key(spark)
    out = surrogates(docs, key, rekeyed(docs, key))
    kinds = F.transform("entities", lambda e: e["kind"])
    return out.select("doc_id", "text", "n_entities", F.array_join(F.array_sort(F.array_distinct(kinds)), ",").alias("kinds"))
