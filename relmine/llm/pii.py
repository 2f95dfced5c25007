"""Personal data replaced by surrogates of the same type.

Detected: mail addresses, phone numbers, IPv4 addresses, card and account numbers, IBANs, social security
numbers, secrets (long hexadecimal or assigned tokens) and names (after titles or introductions, or a known
given name before a capitalised word).  A surrogate depends on a key and on the entity's canonical form alone,
so an entity has one surrogate in all documents.  It keeps

* the format: digits for digits, letters for letters of the same case and script, separators, country
  codes, private or public address ranges, valid check digits;
* a name's script, and the gender of given names that are known.

Names are replaced word by word (and by the parts of hyphened words), so "Mr. Smith", "Dr. Smith", "Ann Smith" and "SMITH"
agree; so do a Russian name's two genders, and a phone number with and without its country code of 1.  A known given name moves
on in a keyed cycle through its list, which maps no name to itself; all others are made of syllables of the script.
Numbers, addresses and secrets go through keyed permutations of their own format.  Distinct entities so get distinct surrogates but for
rare coincidences.  Surrogates are checked over the corpus as they are printed: one that is
itself an entity of the corpus, or that two entities share (names), is drawn again with the next turn
of the key, names a syllable longer with each second turn, until none is left.  A format so full of the corpus's own entities that ``ROUNDS`` turns find no room
gets one symbol more with each further turn (addresses of hosts can't: they raise an error).  What had to be drawn again is looked up when texts are rewritten.

Null texts stay null, empty ones empty; texts without entities are returned unchanged.  Rows that repeat an id, or have
none, are rewritten each by its own text; an empty table gives an empty table; n_entities replaces a column of that name, all others stay.
"""

from __future__ import annotations

import functools
import hmac
import re
from hashlib import sha256
from unicodedata import decimal

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relmine.llm import exchange, vec
from relmine.llm.exchange import bound_batches, ensure_checkpoint_dir

KEY = b"change this key"
#: Entities drawn again are broadcast up to this many; beyond it they are joined.
MOST_BROADCAST = 50_000
ROUNDS = 20

# Given names by gender and script, ends of made names, syllables, titles.
GIVEN = {
    ("f", "latin"): "Maria Anna Emma Laura Julia Sofia Clara Elena Marta Lucia Alice Camille Claire Louise Manon Sarah Emily Hannah Grace Olivia Ingrid Heike Sabine Monika Petra Carmen Pilar Isabel Beatriz Rosa Nora Helen Susan Karen Linda Nancy Betty Ruth Diane Joan".split(),
    ("m", "latin"): "James John Robert Michael David William Thomas Daniel Paul Mark Peter Hans Klaus Stefan Jürgen Wolfgang Pierre Jean Louis Henri Marcel Antoine Carlos Juan Miguel Pablo Diego Javier Luis Jorge Andrew Kevin Brian George Edward Ronald Kenneth Steven Frank Walter".split(),
    ("f", "cyrillic"): "Анна Мария Елена Ольга Татьяна Наталья Ирина Светлана Юлия Екатерина Дарья Полина".split(),
    ("m", "cyrillic"): "Иван Пётр Алексей Дмитрий Сергей Андрей Михаил Николай Владимир Павел Егор Роман".split(),
    ("f", "greek"): "Μαρία Ελένη Αικατερίνη Σοφία Άννα Ειρήνη Δήμητρα Γεωργία".split(),
    ("m", "greek"): "Γιώργος Δημήτρης Νίκος Κώστας Γιάννης Πέτρος Παύλος Ανδρέας".split(),
}
SYLLABLES = {k: [c + v for c in cs for v in vs] for k, cs, vs in (("latin", "bdfghklmnprstvw", "aeiou"), ("cyrillic", "бвгдзклмнпрстх", "аеиоу"), ("greek", "βγδζθκλμνπρστφχ", "αεηιου"))}
#: Ends of made names by script: given names by gender, and all others.
ENDS = {
    "latin": {"f": "na lia ra".split(), "m": "ric mir don".split(), "": "ner ler mann son berg wick ford ton vik dorf rell lund mar quist gard bach".split()},
    "cyrillic": {"f": "на ля ра".split(), "m": "слав мир дан".split(), "": "ов ев ин".split()},
    "greek": {"f": "να ρα λία".split(), "m": "νος μος ρης".split(), "": "ίδης άκης όπουλος".split()},
}
FEMININE = ("ова", "ева", "ёва", "ина", "ына")
TITLES = "Mr Mrs Ms Miss Herr Frau Monsieur Madame Mme Señor Señora Sr Sra Dr Prof".split()
INTRODUCTIONS = ("my name is", "My name is", "mein Name ist", "Mein Name ist", "je m'appelle", "Je m'appelle", "me llamo", "Me llamo")
_GENDER = {n: (g, s) for (g, s), names in GIVEN.items() for n in names}
_GIVEN = {n.lower(): at for n, at in _GENDER.items()}
_PART = re.compile(r"[^\W\d_]+")
_WORD = r"[^\W\d_]+(?:['’-][^\W\d_]+)*"
_HINT, _ANY_HINT = re.compile(r"[@0-9]"), re.compile(r"[@\d]")
_KEY = re.compile(r"[a-f]{32}|[A-F]{32}|(?:sk|pk|ghp|xox[bp]|AKIA)[-_]?[A-Za-z_-]{16}")
_ASSIGNED = re.compile(r"(?i:token|secret|passw|api)")
_WHOLE = re.compile(r"\w+")
_GIVEN_BYTES = frozenset(n.encode() for n in _GENDER)
_SPACED = bytes(b if b > 127 or chr(b).isalnum() or chr(b) in "_-" else 32 for b in range(256))
_NAME_HINTS = tuple(f"{t}{end}" for t in TITLES for end in (". ", " ")) + INTRODUCTIONS
_PATTERNS = re.compile(
    r"(?P<email>[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?\.)+[A-Za-z]{2,})"
    r"|(?P<iban>\b[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,4})?\b)"
    r"|(?P<secret>(?<![A-Za-z0-9])(?:[0-9a-f]{32,}|[0-9A-F]{32,}|(?:sk|pk|ghp|xox[bp]|AKIA)[-_]?[A-Za-z0-9_-]{16,})(?![A-Za-z0-9]))"
    r"|(?P<assigned>(?i:\b(?:token|secret|password|passwd|api[_-]?key)\b)\s*[=:]\s*[\"']?(?P<value>[A-Za-z0-9_+/.-]{12,}))"
    r"|(?P<ip>(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?![\d]|\.\d))"
    r"|(?P<phone>\+\d{1,3}[ .-]?(?:\(\d{1,4}\)|\d{1,4})(?:[ .-]?\d{2,4}){2,4}(?!\d)|\(\d{3}\) ?\d{3}[ .-]\d{4}(?!\d)|(?<![\d.-])\d{3}[.-]\d{3}[.-]\d{4}(?![\d-]))"
    r"|(?P<ssn>(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-]))"
    r"|(?P<card>(?<![\w.-])(?:\d{4}[ -]){3}\d{1,7}(?![\w-])|(?<![\w.-])\d{13,19}(?![\w-]))"
)
_TITLED = re.compile(rf"\b(?P<title>{'|'.join(TITLES)})\b\.? (?P<name>{_WORD}(?: {_WORD})?)")
_SAID = re.compile(rf"(?:{'|'.join(INTRODUCTIONS)}) (?P<name>{_WORD}(?: {_WORD})?)")
_FULL = re.compile(rf"\b(?P<name>(?:{'|'.join(_GENDER)}) {_WORD})")


def _hinted(text: str, words: set[bytes]) -> bool:
    """False only where no pattern can match: no digit, no at sign, no long word that is a key, nothing assigned."""
    if (_HINT if text.isascii() else _ANY_HINT).search(text):
        return True
    if max(map(len, words), default=0) >= 18 and _KEY.search(text):
        return True
    return ("=" in text or ":" in text) and _ASSIGNED.search(text) is not None


def _given(words: set[bytes]) -> bool:
    """Whether a given name is a whole word; words still hold hyphens and signs of other scripts."""
    if not _GIVEN_BYTES.isdisjoint(words):
        return True
    odd = b" ".join(w for w in words if b"-" in w or not w.isascii())
    return bool(odd) and not _GENDER.keys().isdisjoint(_WHOLE.findall(odd.decode("utf-8", "surrogatepass")))


def find(text: str | None) -> list[tuple[int, int, str, str]]:
    """Entities of a text in order, none overlapping: start, end, type, surface."""
    found: list[tuple[int, int, str, str]] = []
    if not text:
        return found
    words = set(text.encode("utf-8", "surrogatepass").translate(_SPACED).split())
    if _hinted(text, words):
        for m in _PATTERNS.finditer(text):
            kind = m.lastgroup if m.lastgroup != "value" else "assigned"
            a, b = m.span("value") if m["assigned"] else m.span()
            kind = "secret" if m["assigned"] else next(k for k in ("email", "iban", "secret", "ip", "phone", "ssn", "card") if m[k])
            if kind != "iban" or _mod97(text[a:b]) == 1:
                found.append((a, b, kind, text[a:b]))
    known = any(h in text for h in _NAME_HINTS)
    if known or _given(words):
        for p in (_TITLED, _SAID, _FULL):
            for m in p.finditer(text):
                words = m["name"].split(" ")
                kept = [w for i, w in enumerate(words) if w[0].isupper() and all(x[0].isupper() for x in words[: i + 1])]
                if not kept or (p is _FULL and len(kept) < 2):
                    continue
                a = m.start("name")
                found.append((a, a + len(" ".join(kept)), "name", " ".join(kept)))
    found.sort(key=lambda e: (e[0], -e[1]))
    out: list[tuple[int, int, str, str]] = []
    for e in found:
        if not out or e[0] >= out[-1][1]:
            out.append(e)
    return out


def _ascii(text: str) -> str:
    """With the digits of other scripts as 0 to 9."""
    return text if text.isascii() else "".join(str(decimal(c)) if c.isdecimal() else c for c in text)


def _digits_of(surface: str, text: str) -> str:
    """The text with digits of the script that the surface has."""
    zero = next((ord(c) - decimal(c) for c in surface if c.isdecimal()), 48)
    return text if zero == 48 else "".join(chr(zero + int(c)) if c in _CLASSES[0] else c for c in text)


def units(kind: str, surface: str) -> list[tuple[int, int]]:
    """The spans of a mention that are replaced each by itself: a name's words and their parts, but for what stands before an apostrophe (O'Neil)."""
    if kind != "name":
        return [(0, len(surface))]
    return [m.span() for m in _PART.finditer(surface) if m.end() - m.start() > 2 or surface[m.end() : m.end() + 1] not in ("'", "’")]


def canonical(kind: str, surface: str) -> str:
    """Equal for mentions of one entity: case of addresses and names and separators of numbers don't count."""
    if kind == "email":
        return surface.lower()
    if kind in ("card", "ssn", "iban"):
        return re.sub(r"[ -]", "", _ascii(surface))
    if kind == "phone":
        digits = re.sub(r"[^\d+]", "", _ascii(surface))
        return digits if digits.startswith("+") or len(digits) != 10 else "+1" + digits
    if kind == "ip":
        return _ascii(surface)
    if kind == "name":
        low = surface.lower()
        return low[:-1] if low.endswith(FEMININE) and low not in _GIVEN else low
    return surface


def _number(key: bytes, *parts: object) -> int:
    return int.from_bytes(hmac.new(key, "\x1f".join(map(str, parts)).encode(), sha256).digest()[:16], "big")


def permuted(symbols: str, alphabet: str, key: bytes, tweak: str) -> str:
    """A keyed permutation of the strings of this length over the alphabet (a balanced network of 10 turns)."""
    base, n = len(alphabet), len(symbols)
    value = {c: i for i, c in enumerate(alphabet)}
    cut = n // 2
    sizes = [base**cut, base ** (n - cut)]
    halves = [0, 0]
    for i, c in enumerate(symbols):
        halves[i >= cut] = halves[i >= cut] * base + value[c]
    for turn in range(10):
        me = turn & 1
        halves[me] = (halves[me] + _number(key, tweak, n, turn, halves[1 - me])) % sizes[me]
    out = []
    for h, length in zip(halves, (cut, n - cut), strict=True):
        digits = []
        for _ in range(length):
            h, d = divmod(h, base)
            digits.append(alphabet[d])
        out += digits[::-1]
    return "".join(out)


_CLASSES = ("0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ")


def _same_shape(text: str, key: bytes, tweak: str) -> str:
    """Digits, small and capital letters each permuted among themselves, the rest in place."""
    shape = "".join("0" if c in _CLASSES[0] else "a" if c in _CLASSES[1] else "A" if c in _CLASSES[2] else c for c in text)
    out = list(text)
    for name, alphabet in zip("0aA", _CLASSES, strict=True):
        at = [i for i, c in enumerate(shape) if c == name]
        if at:
            for i, c in zip(at, permuted("".join(text[i] for i in at), alphabet, key, f"{tweak}/{shape}/{name}"), strict=True):
                out[i] = c
    return "".join(out)


def _luhn(digits: str) -> int:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (2 if i % 2 == 0 else 1)
        total += d - 9 if d > 9 else d
    return -total % 10


def _mod97(text: str) -> int:
    s = text.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97


def _range(octets: list[int]) -> str:
    a, b = octets[:2]
    return "private" if a == 10 or (a == 172 and 16 <= b < 32) or (a, b) == (192, 168) else "loop" if a == 127 else "other" if a == 0 or a >= 224 else "public"


def script(text: str) -> str:
    for c in text:
        if "Ͱ" <= c <= "Ͽ" or "ἀ" <= c <= "῿":
            return "greek"
        if "Ѐ" <= c <= "ӿ":
            return "cyrillic"
    return "latin"


@functools.lru_cache(maxsize=64)
def _next_given(key: bytes, gender: str, kind_of: str) -> dict[str, str]:
    """The keyed cycle through a list of given names."""
    own = sorted((n.lower() for n in GIVEN[gender, kind_of]), key=lambda n: _number(key, "given", n))
    return dict(zip(own, own[1:] + own[:1], strict=True))


def _made(number: int, kind_of: str, gender: str, turn: int) -> str:
    """A name of the script; the names there are grow with the turn without end."""
    own, ends, out = SYLLABLES[kind_of], ENDS[kind_of][gender], ""
    for _ in range(3 + turn // 2):
        number, at = divmod(number, len(own))
        out += own[at]
    return out + ends[number % len(ends)]


def surrogate(kind: str, canon: str, key: bytes = KEY, turn: int = 0) -> str:
    """The replacement of a canonical form, itself in canonical form."""
    tweak = f"{kind}/{turn}"
    more = max(0, turn + 1 - ROUNDS)
    if kind == "email":
        local, _, domain = canon.partition("@")
        first, _, rest = domain.partition(".")
        return _same_shape(local + "a" * more, key, f"{tweak}@{domain}") + "@" + _same_shape(first, key, "host/" + rest) + "." + rest
    if kind == "card":
        if len(canon) > 2 and _luhn(canon[:-1]) == int(canon[-1]):
            body = permuted(canon[:-1] + "0" * more, _CLASSES[0], key, tweak + "/valid")
            return body + str(_luhn(body))
        shifted = canon  # the check digit's distance from the valid one is kept, so it stays not valid
        gap = (int(canon[-1]) - _luhn(canon[:-1])) % 10
        body = permuted(shifted[:-1] + "0" * more, _CLASSES[0], key, f"{tweak}/{gap}")
        return body + str((_luhn(body) + gap) % 10)
    if kind == "iban":
        body = _same_shape(canon[4:] + "0" * more, key, tweak + canon[:2])
        return canon[:2] + f"{98 - _mod97(canon[:2] + '00' + body):02d}" + body
    if kind == "phone":
        keep = 2 if canon.startswith("+1") else 3 if canon.startswith("+") else 0
        return canon[:keep] + permuted(canon[keep:] + "0" * more, _CLASSES[0], key, tweak + canon[:keep])
    if kind == "ip":
        octets = [int(x) for x in canon.split(".")]
        own, value = _range(octets), octets
        while True:  # walk the permutation until the address is in the same range again
            bits = permuted("".join(f"{x:08b}" for x in value), "01", key, tweak)
            value = [int(bits[i : i + 8], 2) for i in range(0, 32, 8)]
            if _range(value) == own:
                return ".".join(map(str, value))
    if kind == "name":
        gender, kind_of = _GIVEN.get(canon) or ("", script(canon))
        return _next_given(key, gender, kind_of)[canon] if gender and not turn else _made(_number(key, tweak, canon), kind_of, gender, turn)
    if kind == "ssn":
        return permuted(canon + "0" * more, _CLASSES[0], key, tweak)
    if re.fullmatch(r"[0-9a-f]+|[0-9A-F]+", canon):
        return permuted(canon + "0" * more, "0123456789abcdef" if canon == canon.lower() else "0123456789ABCDEF", key, tweak)
    return _same_shape(canon + "0" * more, key, tweak)


def dressed(kind: str, surface: str, canon: str) -> str:
    """The surrogate's canonical form in the surface's format."""
    if kind == "name":
        low = surface.lower()
        canon += "а" if low != canonical(kind, surface) else ""
        return canon.upper() if len(surface) > 1 and surface.isupper() else canon.capitalize()
    if kind == "phone" and "+" not in surface and canon.startswith("+1"):
        canon = canon[2:]
    if kind == "email" and surface != surface.lower():
        at = surface.index("@")
        like = surface[:at] + surface[at - 1] * (len(canon) - len(surface)) + surface[at:]
        return "".join(c.upper() if s.isupper() else c for c, s in zip(canon, like, strict=True))
    if kind in ("card", "ssn", "iban", "phone"):
        rest = iter(_digits_of(surface, canon))
        return "".join(c if c in " -().+/" and not (c == "+" and next(rest) is None) else next(rest) for c in surface) + "".join(rest)
    return _digits_of(surface, canon) if kind == "ip" else canon


def rewrite(text: str | None, key: bytes = KEY, again: dict[tuple[str, str], str] | None = None) -> tuple[str | None, int]:
    """The text with surrogates, and the number of mentions replaced."""
    found = find(text)
    if not found:
        return text, 0
    out, at = [], 0
    for begin, _, kind, surface in found:
        for a, b in units(kind, surface):
            own = surface[a:b]
            canon = canonical(kind, own)
            new = (again or {}).get((kind, canon)) or surrogate(kind, canon, key)
            out += [text[at : begin + a], dressed(kind, own, new)]
            at = begin + b
    return "".join([*out, text[at:]]), len(found)


def entities(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, mark, kind, canon, start, end): one row per mention, or word of a name; mark is a hash of the row's text."""

    @F.pandas_udf("array<struct<kind:string,canon:string,start:int,end:int>>")
    def mentions(texts: pd.Series) -> pd.Series:
        return pd.Series([[{"kind": k, "canon": canonical(k, s[a:b]), "start": at + a, "end": at + b} for at, _, k, s in find(t) for a, b in units(k, s)] for t in texts], dtype=object)

    own = F.col(text).cast("string")
    rows = docs.select(F.col(id_col).alias("id"), F.xxhash64(own).alias("mark"), mentions(own).alias("m"))
    return rows.select("id", "mark", F.explode("m").alias("m")).select(F.col("id").alias(id_col), "mark", "m.kind", "m.canon", "m.start", "m.end")


def drawn_again(mentions: DataFrame, key: bytes = KEY) -> DataFrame:
    """(kind, canon, surrogate) of the entities whose first surrogate is taken."""

    @F.pandas_udf("string")
    def draw(kind: pd.Series, canon: pd.Series, turn: pd.Series) -> pd.Series:
        return pd.Series([surrogate(k, c, key, int(t)) for k, c, t in zip(kind, canon, turn, strict=True)], dtype=object)

    ensure_checkpoint_dir(mentions.sparkSession)
    known = mentions.select("kind", "canon").distinct().withColumn("turn", F.lit(0)).withColumn("new", draw("kind", "canon", "turn")).checkpoint()
    turn = 0
    while True:
        turn += 1
        taken = known.join(known.select("kind", F.col("canon").alias("new")).distinct(), ["kind", "new"], "left_semi").select("kind", "canon")
        first = known.groupBy("kind", "new").agg(F.min(F.struct("turn", "canon")).alias("f"), F.count("*").alias("c")).where("c > 1")
        shared = known.join(first, ["kind", "new"]).where(F.col("canon") != F.col("f.canon")).select("kind", "canon")
        bad = taken.union(shared).distinct().withColumn("bad", F.lit(1))
        if bad.isEmpty():
            break
        if turn >= 4 * ROUNDS and not bad.where("kind = 'ip'").isEmpty():
            raise ValueError("no host addresses left to draw from")
        redrawn = draw("kind", "canon", F.lit(turn))
        marked = known.join(bad, ["kind", "canon"], "left")
        keep = marked.where("bad is null").drop("bad")
        known = keep.union(marked.where("bad = 1").select("kind", "canon", F.lit(turn).alias("turn"), redrawn.alias("new"))).checkpoint()
    return known.where("turn > 0").select("kind", "canon", F.col("new").alias("surrogate"))


def pseudonymise(docs: DataFrame, key: bytes = KEY, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """docs with the text rewritten and n_entities, the number of mentions replaced."""
    bound_batches(docs.sparkSession)
    found = entities(docs, id_col, text)
    again = drawn_again(found, key)
    few = again.limit(MOST_BROADCAST + 1).collect()
    kept = [c for c in docs.columns if c != "n_entities"]
    if len(few) <= MOST_BROADCAST:
        shared = docs.sparkSession.sparkContext.broadcast({(r.kind, r.canon): r.surrogate for r in few})

        source = docs.select(*[F.col(c).cast("string").alias(c) if c == text else F.col(c) for c in kept])

        def changed(batches):
            for batch in batches:
                for at in range(0, batch.num_rows, 128):
                    part = batch.slice(at, 128)
                    new = [rewrite(t, key, shared.value) for t in part[text].to_pylist()]
                    columns = [pa.array([x[0] for x in new], part.schema.field(text).type) if c == text else part[c] for c in part.schema.names]
                    yield pa.RecordBatch.from_arrays([*columns, pa.array([x[1] for x in new], pa.int32())], [*part.schema.names, "n_entities"])
                vec.give_back()

        return source.mapInArrow(changed, T.StructType([*source.schema.fields, T.StructField("n_entities", T.IntegerType())]))
    else:
        id_name, mark, own_name = (exchange.fresh(c, docs.columns) for c in ("id", "mark", "again"))
        own = found.select(F.col(id_col).alias(id_name), F.col("mark").alias(mark), "kind", "canon").distinct().join(again, ["kind", "canon"])
        own = own.groupBy(id_name, mark).agg(F.collect_list(F.struct("kind", "canon", "surrogate")).alias(own_name))

        @F.pandas_udf("struct<text:string,n:int>")
        def changed_by(texts: pd.Series, lists: pd.Series) -> pd.DataFrame:
            known = ({(x["kind"], x["canon"]): x["surrogate"] for x in (own if own is not None else [])} for own in lists)
            return pd.DataFrame([rewrite(t, key, k) for t, k in zip(texts, known, strict=True)], columns=["text", "n"])

        same = docs[id_col].eqNullSafe(F.col(id_name)) & (F.xxhash64(docs[text].cast("string")) == F.col(mark))
        rows = docs.join(own, same, "left").withColumn(own_name, changed_by(F.col(text).cast("string"), F.col(own_name)))
    return rows.select(*[F.col(f"{own_name}.text").alias(c) if c == text else F.col(c) for c in kept], F.col(f"{own_name}.n").alias("n_entities"))
