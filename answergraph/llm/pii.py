"""Personal data: detected entities get keyed surrogates of the same type and format.

Every surrogate is the image of the entity's canonical form under a keyed permutation without fixed points of all
values of that format, so one entity always gets the same surrogate (coreference), different entities get different
ones (distinctness), none keeps its own value, and no table of entities is needed.  Formats keep their classes:
letters and digits, case, separators, Luhn and IBAN check digits, country codes, address ranges; given names keep gender
and script, surnames script and the pattern of vowels.  After a run the distinctness is checked over all entities of
the corpus, by keyed digests.
"""

from __future__ import annotations

import hashlib
import ipaddress
import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Scratch, free_name, table

# Given names by script and gender, titles, vowels.  A surrogate is taken from the same list.
GIVEN = {
    ("latin", "f"): "Alice Amelie Ana Anna Carmen Charlotte Claire Clara Elena Elise Emily Emma Eva Hannah Helena Isabel Julia Karen Laura Lea Linda Lucia Margaret Maria Marie Marta Mary Nina Nora Olivia Paula Rosa Sarah Sofia Sophie Susan".split(),
    ("latin", "m"): "Adam Alexander Andreas Antonio Bernard Carlos Charles Daniel David Diego Felix Frank George Hans Henri Jack Jacques James Javier Jean John Jonas Jose Juan Karl Louis Lukas Michael Miguel Paul Peter Pierre Robert Thomas Tobias William".split(),
    ("cyrillic", "f"): "Анна Вера Дарья Елена Ирина Мария Наталья Ольга Светлана Татьяна".split(),
    ("cyrillic", "m"): "Александр Алексей Андрей Борис Виктор Дмитрий Иван Михаил Николай Сергей".split(),
}
# Country codes of two digits; 1 and 7 have one, all others three.
COUNTRY_CODES = frozenset("20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98".split())
TITLES = {"Mr": "m", "Mrs": "f", "Ms": "f", "Miss": "f", "Herr": "m", "Herrn": "m", "Frau": "f", "Mme": "f", "Mlle": "f", "Monsieur": "m", "Madame": "f", "Señor": "m", "Señora": "f", "Sr": "m", "Sra": "f", "Dr": "", "Prof": ""}
ALPHABETS = ["aeiou", "bcdfghjklmnpqrstvwxyz", "áéíóúàèìòùâêîôûäëïöü", "ñçšžčćđ", "аеиоуыэюя", "бвгджзйклмнпрстфхцчшщ", "αεηιουω", "βγδζθκλμνξπρστφχψ", "0123456789"]
CLASS_OF = {c: i for i, alphabet in enumerate(ALPHABETS) for c in alphabet}
DIGITS, HEX, UPPER = "0123456789", "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LETTER_CLASS = {c: "abcdefghijklmnopqrstuvwxyz" for c in "abcdefghijklmnopqrstuvwxyz"} | {c: DIGITS for c in DIGITS}
# Address blocks with a meaning of their own: a surrogate stays in its block, or outside of all of them.
BLOCKS = [ipaddress.IPv4Network(n) for n in (
    "0.0.0.0/8", "10.0.0.0/8", "100.64.0.0/10", "127.0.0.0/8", "169.254.0.0/16", "172.16.0.0/12", "192.0.0.0/24", "192.0.2.0/24", "192.88.99.0/24",
    "192.168.0.0/16", "198.18.0.0/15", "198.51.100.0/24", "203.0.113.0/24", "224.0.0.0/4", "240.0.0.0/4",
)]

EMAIL = re.compile(r"(?<![\w.+%-])[A-Za-z0-9](?:[\w.+%-]*[A-Za-z0-9_])?@(?:[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?\.)+[A-Za-z]{2,}(?![\w-])", re.A)
IPV4 = re.compile(r"(?<![\w.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?![\w]|\.\d)", re.A)
IPV6 = re.compile(r"(?<![\w:.])(?:[0-9A-Fa-f]{1,4}:){2,7}(?::?[0-9A-Fa-f]{1,4}){1,7}(?![\w:]|\.\d)", re.A)
CARD = re.compile(r"(?<![\w.-])\d(?:[ -]?\d){12,18}(?![\w]|-\d)", re.A)
SSN = re.compile(r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w]|-\d)", re.A)
IBAN = re.compile(r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,4})?(?!\w)", re.A)
PHONE = re.compile(r"(?<![\w.+])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)[ .-]?|\d{2,4}[ .-])\d{3,4}[ .-]?\d{3,4}(?!\w|[.-]\d)|(?<![\w.])\+\d{8,15}(?!\w)", re.A)
CLOUD_KEY = re.compile(r"(?<!\w)(?:AKIA|ASIA)[A-Z0-9]{16}(?!\w)", re.A)
SECRET = re.compile(r"(?i:\b(?:token|secret|api[_-]?key|access[_-]?key|password|passwd|pwd|auth))[\"']?\s*[:=]\s*[\"']?([A-Za-z0-9_\-+/=.]{8,})(?<![.])", re.A)
NAME = r"[^\W\d_a-zß-öø-ÿа-я][^\W\d_]*(?:-[^\W\d_]+)?"
WORDS = re.compile(r"[^\W\d_]+(?:-[^\W\d_]+)*")
TITLED = re.compile(rf"\b({'|'.join(TITLES)})\.?[ \t]+({NAME}(?:[ \t]+{NAME}){{0,2}})")
HEXADECIMAL = re.compile(r"[0-9a-f]+")


class Surrogates:
    """Keyed permutations and the formats built on them.  `given`: given names by script and gender, found and made."""

    ROUNDS = 8

    def __init__(self, key: str, given: dict[tuple[str, str], list[str]] | None = None):
        self.key = hashlib.blake2b(key.encode(), digest_size=32).digest()
        self.names = GIVEN if given is None else given
        self.gender = {n: kind for kind, names in self.names.items() for n in names}
        names = "|".join(map(re.escape, self.gender))
        self.paired = re.compile(rf"\b({names})[ \t]+({NAME})" if names else r"(?!)")

    def digest(self, kind: str, value: str) -> bytes:
        """16 bytes: even of 10^12 entities no two are likely to share one."""
        return hashlib.blake2b(f"{kind}\0{value}".encode("utf-8", "surrogatepass"), key=self.key, digest_size=16).digest()

    def _walk(self, x: int, n: int, tweak: str, back: bool) -> int:
        half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
        mask = (1 << half) - 1
        size = -(-half // 8)

        def f(r: int, v: int) -> int:
            h = hashlib.blake2b(f"{tweak}\0{r}\0{v}".encode(), key=self.key, digest_size=min(64, size))
            raw = h.digest() if size <= 64 else hashlib.shake_256(h.digest()).digest(size)
            return int.from_bytes(raw, "little") & mask

        while True:
            a, b = x >> half, x & mask
            for r in reversed(range(self.ROUNDS)) if back else range(self.ROUNDS):
                a, b = (b ^ f(r, a), a) if back else (b, a ^ f(r, b))
            x = a << half | b
            if x < n:
                return x

    def move(self, x: int, n: int, tweak: str) -> int:
        """A bijection of 0..n-1 without fixed points (for n > 1): one step along a keyed cycle through all values."""
        return self._walk((self._walk(x, n, tweak, False) + 1) % n, n, tweak, True) if n > 1 else x

    def within(self, x: int, n: int, tweak: str, member) -> int:
        """The same on the members among 0..n-1, of which x is one: it steps on to the next member."""
        x = self.move(x, n, tweak)
        while not member(x):
            x = self.move(x, n, tweak)
        return x

    def classes(self, text: str, alphabets: list[str], tweak: str) -> str:
        """Moves each character within its alphabet, all of them as one number in mixed radix."""
        x, n = 0, 1
        for c, alphabet in zip(text, alphabets):
            x, n = x * len(alphabet) + alphabet.index(c), n * len(alphabet)
        y, out = self.move(x, n, tweak + "\0" + "".join(a[0] for a in alphabets)), []
        for alphabet in reversed(alphabets):
            y, k = divmod(y, len(alphabet))
            out.append(alphabet[k])
        return "".join(reversed(out))

    def lettered(self, text: str, tweak: str) -> str:
        """Letters to letters and digits to digits, in their case; other characters stay."""
        low = text.lower()
        at = [i for i, c in enumerate(low) if c in LETTER_CLASS]
        new = self.classes("".join(low[i] for i in at), [LETTER_CLASS[low[i]] for i in at], tweak)
        out = list(text)
        for i, c in zip(at, new):
            out[i] = c.upper() if text[i].isupper() else c
        return "".join(out)

    def refill(self, text: str, digits: str) -> str:
        fresh = iter(digits)
        return "".join(next(fresh) if c.isdigit() else c for c in text)

    def email(self, text: str) -> tuple[str, str]:
        local, _, domain = text.partition("@")
        labels = domain.split(".")
        keep = 2 if len(labels) > 1 and labels[-2].lower() == "example" else 1
        host = ".".join([self.lettered(".".join(labels[:-keep]), "host")] + labels[-keep:]) if len(labels) > keep else domain
        return text.lower(), self.lettered(local, f"local\0{domain.lower()}") + "@" + host

    def ipv4(self, text: str) -> tuple[str, str]:
        x = int(ipaddress.IPv4Address(text))
        for own in BLOCKS:
            base = int(own.network_address)
            if 0 <= x - base < own.num_addresses:
                return text, str(ipaddress.IPv4Address(base + self.move(x - base, own.num_addresses, str(own))))
        blocks = [(int(b.network_address), b.num_addresses) for b in BLOCKS]
        y = self.within(x, 1 << 32, "ipv4", lambda y: not any(0 <= y - base < n for base, n in blocks))
        return text, str(ipaddress.IPv4Address(y))

    def ipv6(self, text: str) -> tuple[str, str] | None:
        try:
            x = int(ipaddress.IPv6Address(text))
        except ValueError:
            return None
        low = (1 << 112) - 1
        return str(ipaddress.IPv6Address(x)), str(ipaddress.IPv6Address(x & ~low | self.move(x & low, low + 1, "ipv6")))

    def card(self, text: str) -> tuple[str, str] | None:
        digits = "".join(c for c in text if c.isdigit())
        if digits[0] not in "3456" or len(set(digits)) < 3:
            return None

        def check(body: str) -> int:
            total = 0
            for i, c in enumerate(reversed(body)):
                d = int(c) * (2 if i % 2 == 0 else 1)
                total += d - 9 if d > 9 else d
            return -total % 10

        body = digits[0] + self.classes(digits[1:-1], [DIGITS] * (len(digits) - 2), f"card{digits[0]}")
        off = (int(digits[-1]) - check(digits[:-1])) % 10  # a number that fails the check still fails it, by as much
        return digits, self.refill(text, body + str((check(body) + off) % 10))

    def ssn(self, text: str) -> tuple[str, str]:
        """Numbers that may be issued stay such numbers, all others stay others."""
        digits = text.replace("-", "")

        def valid(x: int) -> bool:
            area, rest = divmod(x, 10**6)
            return 0 < area < 900 and area != 666 and rest // 10**4 > 0 and rest % 10**4 > 0

        own = valid(int(digits))
        return digits, self.refill(text, f"{self.within(int(digits), 10**9, 'ssn', lambda x: valid(x) == own):09d}")

    def iban(self, text: str) -> tuple[str, str] | None:
        plain = text.replace(" ", "")

        def rest(s: str) -> int:
            return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97

        if not 15 <= len(plain) <= 34 or rest(plain) != 1:
            return None
        body = self.classes(plain[4:], [DIGITS if c.isdigit() else UPPER for c in plain[4:]], plain[:2])
        new = iter(f"{plain[:2]}{98 - rest(plain[:2] + '00' + body):02d}{body}")
        return plain, "".join(c if c == " " else next(new) for c in text)

    def phone(self, text: str) -> tuple[str, str] | None:
        digits = "".join(c for c in text if c.isdigit())
        if not 7 <= len(digits) <= 15 or len(set(digits)) < 3:
            return None
        code, own = self.phone_parts(text)
        first = "23456789" if not code and len(own) == 11 else "123456789"  # eleven digits from 1 on have a country code
        if code in ("", "1") and len(own) == 10:  # the same number with and without its country code
            kinds = [("01" if c in "01" else "23456789") if i in (0, 3) else DIGITS for i, c in enumerate(own)]
            return self.phone_form(text), self.refill(text, code + self.classes(own, kinds, "phone1"))
        kinds = [("0" if c == "0" else first) if i == 0 else DIGITS for i, c in enumerate(own)]
        return self.phone_form(text), self.refill(text, code + self.classes(own, kinds, f"phone{code}"))

    def phone_parts(self, text: str) -> tuple[str, str]:
        """Country code and the rest of the digits, however they are separated."""
        digits = "".join(c for c in text if c.isdigit())
        if text.startswith("+"):
            size = 1 if digits[0] in "17" else 2 if digits[:2] in COUNTRY_CODES else 3
        else:
            size = int(len(digits) == 11 and digits[0] == "1")
        return digits[:size], digits[size:]

    def phone_form(self, text: str) -> str:
        code, own = self.phone_parts(text)
        return own if code in ("", "1") and len(own) == 10 else f"{code}-{own}"

    def cloud_key(self, text: str) -> tuple[str, str]:
        return text, text[:4] + self.classes(text[4:], [DIGITS if c.isdigit() else UPPER for c in text[4:]], "cloud")

    def secret(self, text: str) -> tuple[str, str]:
        """Hexadecimal strings stay such, and others never become one: so the two kinds share no surrogate."""
        if HEXADECIMAL.fullmatch(text):
            return text, self.classes(text, [HEX] * len(text), "secret")
        upper = {c: UPPER for c in UPPER} | LETTER_CLASS
        out = list(text)
        at = [i for i, c in enumerate(text) if c in upper]
        while True:
            for i, c in zip(at, self.classes("".join(out[i] for i in at), [upper[text[i]] for i in at], "secret")):
                out[i] = c
            if not HEXADECIMAL.fullmatch(new := "".join(out)):
                return text, new

    def given(self, name: str, gender: str) -> str | None:
        if name not in self.gender:
            return None
        script, own = self.gender[name]
        names = self.names[script, own]
        return names[self.move(names.index(name), len(names), f"given{script}{own}")]

    def surname(self, name: str) -> str:
        low = name.lower()
        at = [i for i, c in enumerate(low) if c in CLASS_OF and len(low) == len(name)]
        if not at:  # a script without vowels and consonants: common ideographs stand for ideographs
            at = [i for i, c in enumerate(name) if "\u4e00" <= c <= "\u9fa5"]
            span = 0x9FA5 - 0x4E00 + 1
            out = list(name)
            for i in at:
                out[i] = chr(0x4E00 + self.move(ord(name[i]) - 0x4E00, span, f"surname{i}"))
            return "".join(out)
        new, out = self.classes("".join(low[i] for i in at), [ALPHABETS[CLASS_OF[low[i]]] for i in at], "surname"), list(name)
        for i, c in zip(at, new):
            out[i] = c.upper() if name[i].isupper() else c
        return "".join(out)


def find(text: str, make: Surrogates) -> list[tuple[int, int, str, str, str]]:
    """(start, end, kind, canonical form, surrogate) of the entities, in order and without overlaps."""
    found: list = []

    def scan(pattern, kind, build, group=0):
        for m in pattern.finditer(text):
            made = build(m.group(group))
            if made and made[1] != m.group(group):
                found.append((m.start(group), m.end(group), kind, *made))

    if "@" in text:
        scan(EMAIL, "email", make.email)
    if ":" in text or "=" in text:
        scan(SECRET, "secret", make.secret, 1)
    if re.search(r"\d", text):
        for pattern, kind, build in (
            (CLOUD_KEY, "cloud_key", make.cloud_key), (IBAN, "iban", make.iban), (IPV4, "ipv4", make.ipv4), (SSN, "ssn", make.ssn),
            (CARD, "card", make.card), (PHONE, "phone", make.phone),
        ):
            scan(pattern, kind, build)
        if "::" in text or text.count(":") > 6:
            scan(IPV6, "ipv6", make.ipv6)

    known: dict[str, tuple[str, str]] = {}

    def name(start: int, words: str, gender: str) -> None:
        for k, m in enumerate(re.finditer(NAME, words)):
            own = m.group()
            new = make.given(own, gender) or make.surname(own)
            if new != own:
                kind = "given_name" if own in make.gender else "surname"
                found.append((start + m.start(), start + m.end(), kind, own, new))
                if len(own) > 1 and own not in TITLES:  # an initial or a title is no name to look for
                    known[own] = kind, new

    if any(t in text for t in TITLES):
        for m in TITLED.finditer(text):
            name(m.start(2), m.group(2), TITLES[m.group(1)])
    for m in make.paired.finditer(text):
        name(m.start(), m.group(), make.gender[m.group(1)][1])
    for m in WORDS.finditer(text) if known else ():  # all mentions of these names, alone too
        for w in (m,) if m.group() in known else re.finditer(r"[^-]+", m.group()):
            if (own := w.group()) in known:
                start = m.start() + (w.start() if w is not m else 0)
                found.append((start, start + len(own), known[own][0], own, known[own][1]))
    found.sort(key=lambda e: (e[0], -e[1]))  # the kinds found first stay first where spans are equal
    out, end = [], 0
    for e in found:
        if e[0] >= end:
            out.append(e)
            end = e[1]
    return out


def replace_batches(key: str, given: dict | None, columns: list[str], text_column: str | None, entities: str):
    entity = pa.struct([("kind", pa.string()), ("start", pa.int32()), ("length", pa.int32()), ("surrogate", pa.string()), ("entity", pa.binary()), ("image", pa.binary())])

    def run(batches):
        make = Surrogates(key, given)
        for batch in batches:
            texts, lists = [], []
            for value in batch.column(text_column) if text_column else [None] * batch.num_rows:
                text, parts, at, spans = value.as_py() if value is not None else None, [], 0, []
                for start, end, kind, canonical, surrogate in find(text, make) if text else ():
                    parts += [text[at:start], surrogate]
                    at = end
                    image = surrogate.lower() if kind == "email" else make.phone_form(surrogate) if kind == "phone" else surrogate if kind in ("given_name", "surname", "secret", "cloud_key", "ipv4", "ipv6") else "".join(filter(str.isalnum, surrogate))
                    spans.append({"kind": kind, "start": start, "length": end - start, "surrogate": surrogate, "entity": make.digest(kind, canonical), "image": make.digest(kind, image)})
                texts.append("".join([*parts, text[at:]]) if spans else text)
                lists.append(spans)
            cols = [pa.array(texts, pa.string()) if c == text_column else batch.column(c) for c in columns]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(lists, pa.list_(entity))], names=[*columns, entities])

    return run


def collisions(found: DataFrame, entities: str = "_entities") -> DataFrame:
    """Surrogates that stand for more than one entity: kind, image, n.  Empty unless something is broken.

    Entities are made distinct first and combined before the shuffle, so a frequent entity is one row.  Phone numbers
    count in one form, by country code and the other digits.
    """
    pairs = found.select(F.explode(f"`{entities}`").alias("e")).select("e.kind", "e.entity", "e.image").distinct()
    return pairs.groupBy("kind", "image").agg(F.count("*").alias("n")).where("n > 1")


def surrogates(docs: DataFrame, key: str = "surrogates", given: dict[tuple[str, str], list[str]] | None = None, entities: str = "_entities") -> DataFrame:
    """The rows with their text replaced, and `entities`: kind, start and length in the old text, surrogate, keyed digests.

    `given` are the given names, by script and gender, that are known without a title.  Null and empty texts have no
    entities, nor has a table without a column text (in any case); repeated rows are replaced alike, all other columns
    stay as they are (one that has the name `entities` already is a ValueError: choose it by free_name), and an
    empty table gives an empty result.  Raises if two entities of the corpus were to share a surrogate.
    """
    if free_name(docs, entities) != entities:
        raise ValueError(f"there is a column {entities} already")
    scratch = Scratch(docs.sparkSession, "pii")
    spans = T.StructType.fromDDL(f"`{entities}` array<struct<kind:string,start:int,length:int,surrogate:string,entity:binary,image:binary>>")
    schema = T.StructType([*docs.schema.fields, *spans.fields])
    text = next((c for c in docs.columns if c.lower() == "text"), None)
    found = scratch.save(docs.mapInArrow(replace_batches(key, given, docs.columns, text, entities), schema), "replaced")
    if not (bad := collisions(found, entities)).isEmpty():
        raise ValueError(f"surrogates collide: {bad.limit(5).collect()}")
    return found


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return surrogates(docs).select("doc_id", "text", F.size("_entities").alias("n_entities"), F.col("_entities").alias("entities"))


QUERIES = {"op3_pii": op3_pii}
