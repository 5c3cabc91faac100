"""Personal data: detected entities are replaced by keyed surrogates of the same type, script and format.

Values with a format (addresses, numbers, keys) are permuted within it: a keyed Feistel network over the
value's own alphabets, so two values of one format never meet, a value has one surrogate wherever it
stands, and nothing has to be stored. Names are drawn by key from syllables of their script and gender, or, where a script
has no syllables here, from the letters of its own block. A name that a title announces is replaced wherever it stands in
its text, with or without a title. A collision check over the distinct values of the whole corpus then finds
surrogates that two values share or that are themselves values of the corpus, whatever their types, and gives those
a further attempt until none is left.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored

#: Distinct values with a further attempt that may be broadcast; beyond it they are joined with the texts.
BROADCAST_VALUES = 200_000
#: From this attempt on a surrogate may grow beyond its format, which has hardly a free value left; attempts at most.
GROW, ATTEMPTS = 24, 400
ROUNDS = 8
CHUNK_DOCS = 1_000

#: Titles that announce a name, with its gender (fixed values).
TITLES = {
    "Mr": "m", "Mister": "m", "Herr": "m", "Herrn": "m", "Monsieur": "m", "Señor": "m", "Sr": "m", "Signor": "m", "г-н": "m", "господин": "m", "Κύριος": "m",
    "Mrs": "f", "Ms": "f", "Miss": "f", "Frau": "f", "Madame": "f", "Mme": "f", "Señora": "f", "Sra": "f", "Signora": "f", "г-жа": "f", "госпожа": "f", "Κυρία": "f",
    "Sir": "m", "Madam": "f", "Lady": "f", "מר": "m", "גברת": "f", "السيد": "m", "السيدة": "f", "श्री": "m", "श्रीमती": "f",
    "Dr": "n", "Prof": "n", "Professor": "n", "Rev": "n", "Mx": "n",
}
#: Syllables of surrogate names by script, and endings by gender (fixed values).
SYLLABLES = {
    "LATIN": ("ba be bi bo da de di do fa fe ga ge ka ke ki ko la le li lo ma me mi mo na ne ni no pa pe ra re ri ro sa se si so ta te ti to va ve vi vo".split(), {"m": ["n", "r", "s", "l"], "f": ["na", "la", "ra", "sa"], "n": ["n", "l", "th", "m"]}),
    "CYRILLIC": ("ба бе би бо да де ди до га ка ки ко ла ле ли ло ма ме ми мо на не ни но па ра ре ри ро са се со та те ти то ва ве ви во".split(), {"m": ["н", "р", "л", "м"], "f": ["на", "ла", "ра", "ва"], "n": ["ко", "нь", "ль", "рь"]}),
    "GREEK": ("βα βε βι δα δε δι γα κα κε κι κο λα λε λι λο μα με μι μο να νε νι νο πα πε ρα ρε ρι ρο σα σε σι σο τα τε τι το".split(), {"m": ["ς", "νος", "ρος", "λος"], "f": ["να", "λα", "ρα", "σα"], "n": ["ν", "λ", "ξ", "ρ"]}),
}

#: Marks that belong to letters before them, in the scripts of the titles (ranges of code points).
_MARKS = "\u0300-\u036f\u0483-\u0487\u0591-\u05c7\u0610-\u061a\u064b-\u065f\u0670\u0900-\u0903\u093a-\u094f\u0951-\u0957"
_LETTERS = rf"(?:[^\W\d_][{_MARKS}]*)"
_NAME = rf"{_LETTERS}{{2,}}(?:[-'’]{_LETTERS}+)*"
#: Patterns by type; a named group `v`, where there is one, holds the part to replace.
PATTERNS = {
    "email": r"(?<![\w.+-])[\w+-]+(?:\.[\w+-]+)*@(?:[\w-]+\.)+[^\W\d_]{2,}",
    "secret": r"(?i:pass(?:word|wd)?|pwd|token|secret|api[_-]?key|access[_-]?key)[\"']?\s*[=:]\s*[\"']?(?P<secret_v>[A-Za-z0-9_/+-]{8,})",
    "aws": r"(?<![A-Za-z0-9])(?:AKIA|ASIA)[A-Z0-9]{16}(?![A-Za-z0-9])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ip": r"(?<![\w.])(?:(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])(?![\w]|\.\d)",
    "card": r"(?<![\w-])\d(?:[ -]?\d){12,18}(?![\w-])",
    "ssn": r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])",
    "phone": r"(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{1,4}\)[ .-]?)?\d{2,4}(?:[ .-]?\d{2,4}){1,4}(?!\w)|(?<![\w+(])\(\d{3}\) ?\d{3}[ .-]\d{4}(?!\w)|(?<![\w.-])\d{3}[.-]\d{3}[.-]\d{4}(?![\w-])",
}
_TITLED = r"(?<!\w)(?P<title>" + "|".join(sorted(map(re.escape, TITLES), key=len, reverse=True)) + rf")\.?[ \t]+(?P<names>{_NAME}(?:[ \t]+{_NAME})?)"


def _is_card(value: str) -> bool:
    """A valid check digit, or the length and first digits of a common issuer (a number may be mistyped)."""
    digits = [unicodedata.decimal(c) for c in value if c.isdecimal()]
    if _luhn(digits[:-1]) == digits[-1]:
        return True
    two = digits[0] * 10 + digits[1]
    return len(digits) == 16 and (digits[0] == 4 or 51 <= two <= 55 or two == 65) or len(digits) == 15 and two in (34, 37)


class Detector:
    """Spans of entities: (start, end, type, value), left to right, never overlapping."""

    def __init__(self):
        self.numbers = re.compile("|".join(f"(?P<{k}>{p})" for k, p in PATTERNS.items()))
        self.digit = re.compile(r"[\d@]|(?i:pass|pwd|token|secret|key)").search
        self.names = re.compile(_TITLED)
        self.title = re.compile("|".join(re.escape(t) for t in TITLES)).search

    def __call__(self, text: str) -> list[tuple[int, int, str, str]]:
        found = []
        if self.digit(text):
            for m in self.numbers.finditer(text):
                kind = m.lastgroup if m.lastgroup != "secret_v" else "secret"
                part = "secret_v" if kind == "secret" else kind
                a, b = m.span(part)
                if (kind != "secret" or any(c.isdigit() for c in m[part])) and (kind != "card" or _is_card(m[part])):
                    found.append((a, b, kind, m[part]))
        if self.title(text):
            found += self.people(text)
        found.sort()
        out, end = [], -1
        for x in found:
            if x[0] >= end:
                out.append(x)
                end = x[1]
        return out

    def people(self, text: str) -> list[tuple[int, int, str, str]]:
        """Names after a title, and every further mention of them in the text. A given name that stands behind a title of one
        gender and behind others that tell none is one name, of that gender."""
        found, genders, surnames = [], {}, set()
        for m in self.names.finditer(text):
            parts = list(re.finditer(_NAME, m["names"]))
            if parts[0][0][0].islower():
                continue
            if len(parts) > 1 and parts[1][0][0].islower():
                parts = parts[:1]
            for k, p in enumerate(parts):
                given = len(parts) == 2 and k == 0
                a = m.start("names") + p.start()
                found.append((a, a + len(p[0]), given, p[0]))
                if given:
                    genders.setdefault(p[0].lower(), set()).add(TITLES[m["title"]])
                else:
                    surnames.add(p[0])
        if not found:
            return []
        one = {name: "".join(sorted(gs - {"n"})) or "n" for name, gs in genders.items()}
        kind = lambda given, name: f"given_{one[name.lower()][0]}" if given else "surname"
        at = {(a, b) for a, b, _, _ in found}
        out = [(a, b, kind(given, name), name) for a, b, given, name in found]
        known = {name: given for _, _, given, name in found if not given or name not in surnames}
        for m in re.finditer(r"(?<!\w)(?:" + "|".join(sorted(map(re.escape, known), key=len, reverse=True)) + r")(?!\w)", text):
            if m.span() not in at:
                out.append((*m.span(), kind(known[m[0]], m[0]), m[0]))
        return out


def _number(key: bytes, *parts) -> int:
    return int.from_bytes(hashlib.blake2b("\x1f".join(map(str, parts)).encode(), key=key[:64], digest_size=32).digest(), "big")


def permute(values: list[int], sizes: list[int], key: bytes, tweak: str) -> list[int]:
    """A keyed permutation of the mixed-radix numbers with these radices: a Feistel network that adds modulo
    the size of either half."""
    if len(values) < 2:
        return [(v + _number(key, tweak, s)) % s for v, s in zip(values, sizes)]
    half = len(values) // 2

    def join(vs, ss):
        n = 0
        for v, s in zip(vs, ss):
            n = n * s + v
        return n

    def span(ss):
        n = 1
        for s in ss:
            n *= s
        return n

    left, right = join(values[:half], sizes[:half]), join(values[half:], sizes[half:])
    nl, nr = span(sizes[:half]), span(sizes[half:])
    for r in range(ROUNDS):
        if r % 2:
            right = (right + _number(key, tweak, r, left)) % nr
        else:
            left = (left + _number(key, tweak, r, right)) % nl

    def split(n, ss):
        out = []
        for s in reversed(ss):
            n, v = divmod(n, s)
            out.append(v)
        return out[::-1]

    return split(left, sizes[:half]) + split(right, sizes[half:])


def _alphabet(c: str) -> tuple[int, int, int] | None:
    """Value, radix and first code point of the alphabet of a character; None for one that stays."""
    if c.isdecimal():
        v = unicodedata.decimal(c)
        return v, 10, ord(c) - v
    for first, last in (("a", "z"), ("A", "Z"), ("а", "я"), ("А", "Я"), ("α", "ω"), ("Α", "Ρ"), ("Σ", "Ω")):
        if first <= c <= last and c != "ς":
            return ord(c) - ord(first), ord(last) - ord(first) + 1, ord(first)
    return None


def _within_format(value: str, key: bytes, tweak: str, fixed=()) -> str:
    places = [(i, a) for i, c in enumerate(value) if i not in fixed and (a := _alphabet(c))]
    form = "".join("." if i not in fixed and _alphabet(c) else c for i, c in enumerate(value)) + "/" + ",".join(str(a[2]) for _, a in places)
    new = permute([a[0] for _, a in places], [a[1] for _, a in places], key, f"{tweak}/{form}")
    out = list(value)
    for (i, a), v in zip(places, new):
        out[i] = chr(a[2] + v)
    return "".join(out)


def _luhn(digits: list[int]) -> int:
    """The check digit that belongs behind the digits."""
    return -sum(sum(divmod(d * 2, 10)) if i % 2 == 0 else d for i, d in enumerate(reversed(digits))) % 10


def surrogate(kind: str, value: str, key: bytes, attempt: int = 0) -> str:
    """The replacement of a value; equal arguments give equal replacements everywhere."""
    if kind.startswith("given") or kind == "surname":
        return _name(kind, value, key, attempt)
    made = _formatted(kind, value, key, attempt)
    if attempt < GROW or kind == "ip":
        return made
    more = _number(key, kind, value, attempt)
    tail = "".join(str(more // 10**k % 10) for k in range(1 + (attempt - GROW) // 8))
    return tail + made if kind == "email" else made + tail


def _formatted(kind: str, value: str, key: bytes, attempt: int) -> str:
    tweak = f"{kind}/{attempt}"
    if kind == "email":
        at = value.index("@")
        keep = value.rindex(".")  # the top level stays, and with it a reserved second level
        host = value[at + 1 :].split(".")
        if len(host) > 2 and host[-2] == "example":
            keep = keep - len("example") - 1
        return _within_format(value, key, tweak, {at, *range(keep, len(value))})
    if kind == "ip":
        return ".".join(map(str, permute([int(x) for x in value.split(".")], [256] * 4, key, tweak)))
    if kind == "card":
        places = [i for i, c in enumerate(value) if c.isdecimal()]
        digits = [unicodedata.decimal(value[i]) for i in places]
        shift = digits[-1] - _luhn(digits[:-1])  # a valid number stays valid, any other stays invalid alike
        body = digits[:1] + permute(digits[1:-1], [10] * (len(digits) - 2), key, f"{tweak}/{len(digits)}/{digits[0]}/{shift % 10}")
        out = list(value)
        for i, d in zip(places, [*body, (_luhn(body) + shift) % 10]):
            out[i] = chr(ord(value[i]) - unicodedata.decimal(value[i]) + d)
        return "".join(out)
    if kind in ("aws", "iban"):
        keep = 4 if kind == "aws" else 2
        symbols = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"
        if kind == "iban":
            return _within_format(value, key, tweak, set(range(keep)))
        return value[:keep] + "".join(symbols[v] for v in permute([symbols.index(c) for c in value[keep:]], [36] * (len(value) - keep), key, tweak))
    if kind == "secret" and re.fullmatch("[0-9a-f]+", value):
        return "".join("0123456789abcdef"[v] for v in permute([int(c, 16) for c in value], [16] * len(value), key, f"{tweak}/{len(value)}"))
    if kind == "phone":
        lead = re.match(r"\+\d{1,3}(?=[ .(-])|\+\d", value)  # the country code stays
        return _within_format(value, key, tweak, set(range(lead.end())) if lead else ())
    return _within_format(value, key, tweak)


def _script(c: str) -> str:
    return unicodedata.name(c, "LATIN").split()[0]


def _own_letters(c: str) -> list[str]:
    """The letters of a character's script and category in its block of 128 code points."""
    first, kind, script = ord(c) & ~127, unicodedata.category(c), _script(c)
    return [x for x in map(chr, range(first, first + 128)) if unicodedata.category(x) == kind and _script(x) == script]


def _name(kind: str, value: str, key: bytes, attempt: int) -> str:
    """A name of the value's script and, where its script tells it here, gender; longer with further attempts."""
    n = _number(key, kind, value.lower(), attempt)
    longer = (attempt > 2) + (attempt > 6) + max(0, attempt - 6) // 6
    if _script(value[0]) not in SYLLABLES:
        letters = [c for c in value if unicodedata.category(c)[0] == "L"]
        out = [c for c in value]
        for i, c in enumerate(value):
            if unicodedata.category(c)[0] == "L":  # marks and hyphens stay where they are
                own = _own_letters(c)
                n, k = divmod(n, len(own))
                out[i] = own[k]
        more = _own_letters(letters[-1])
        for k in range(longer):
            out.append(more[_number(key, kind, value, attempt, k) % len(more)])
        return "".join(out)
    parts, ends = SYLLABLES[_script(value[0])]
    ends = ends[kind[-1]] if kind.startswith("given") else ends["n"]
    out = ""
    for _ in range(2 + longer + (kind == "surname")):
        n, k = divmod(n, len(parts))
        out += parts[k]
    out += ends[n % len(ends)]
    return out.upper() if value.isupper() and len(value) > 1 else out.capitalize()


def normal(kind: str, value: str) -> str:
    """Mentions that differ in letter case only are one name."""
    return value.lower() if kind == "surname" or kind.startswith("given") else value


def entities(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc (the id), start, stop (code points), type and value of every entity."""
    from pyspark.sql import types as T

    source = df.select(df[id_col].alias("doc"), df[text_col].alias("text"))
    schema = T.StructType([source.schema["doc"], *T.StructType.fromDDL("start int, stop int, type string, value string").fields])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        detect = Detector()
        for b in batches:
            for at in range(0, b.num_rows, CHUNK_DOCS):
                part = b.slice(at, CHUNK_DOCS)
                rows = [(i, *x) for i, t in enumerate(part.column(1).to_pylist()) if t for x in detect(t)]
                docs = part.column(0).take(pa.array([r[0] for r in rows], pa.int64()))
                yield pa.RecordBatch.from_arrays([docs, *(pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int32(), pa.int32(), pa.string(), pa.string()), 1))], names=schema.names)

    return source.mapInArrow(run, schema)


_NORMAL = "CASE WHEN type = 'surname' OR type LIKE 'given%' THEN lower(value) ELSE value END"


def collisions(values: DataFrame, key: bytes) -> DataFrame:
    """type, value, attempt of the distinct values whose surrogate needed a further attempt.

    values: type, value. A surrogate may be no other value's surrogate, and no value of the corpus, of whatever type: of
    those that share one, the first keeps it. The loop ends when a round finds none; each round looks only at surrogates, spread by
    hash. A format without a free value grows from attempt GROW on; ValueError if even so values are left after ATTEMPTS.
    """

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            kinds, vals, tries = (b.column(i).to_pylist() for i in range(3))
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(3)), pa.array([normal(k, surrogate(k, v, key, t)) for k, v, t in zip(kinds, vals, tries)], pa.string())], names=["type", "value", "attempt", "made"])

    schema = "type string, value string, attempt int, made string"
    now = stored(values.distinct().withColumn("attempt", F.lit(0)).mapInArrow(run, schema), "surrogates")
    taken = stored(now.select(F.col("value").alias("made")).distinct(), "taken")
    for _ in range(ATTEMPTS):
        shared = now.groupBy("made").agg(F.min(F.struct("type", "value")).alias("first"), F.count("*").alias("n")).filter("n > 1").select("made", "first")
        real = now.join(taken, "made", "left_semi").select("type", "value", "attempt")
        later = now.join(shared, "made").filter(F.struct("type", "value") != F.col("first")).select("type", "value", "attempt")
        odd = stored(real.union(later).distinct().withColumn("attempt", F.col("attempt") + 1), "collisions")
        if odd.isEmpty():
            return now.filter("attempt > 0").select("type", "value", "attempt")
        rest = now.join(odd.select("type", "value"), ["type", "value"], "left_anti")
        now = stored(rest.unionByName(odd.mapInArrow(run, schema)), "surrogates")
    raise ValueError(f"values without a surrogate of their own after {ATTEMPTS} attempts")


def replace(df: DataFrame, key: bytes, id_col: str = "doc_id", text_col: str = "text", count_col: str = "n_entities", spans_col: str = "spans") -> DataFrame:
    """All columns of df, with text_col rewritten, and count_col and spans_col (of the old text) added.

    key: the secret that surrogates depend on. Null texts stay null, empty texts empty; a column of df that is named like one of the two
    added is replaced by it, all others stay whatever their names; equal values have equal surrogates in all rows, whatever the
    rows' ids; an empty table gives an empty result. Texts are scanned whole.
    """
    values = entities(df, text_col, text_col).select("type", F.expr(_NORMAL).alias("value"))
    odd = stored(collisions(values, key), "attempts")
    free = "tries"
    while free in df.columns:
        free += "_"
    kind = "array<struct<type:string,value:string,attempt:int>>"
    if odd.count() <= BROADCAST_VALUES:
        tries = {(r["type"], r["value"]): r["attempt"] for r in odd.toLocalIterator()}  # of the bounded size just checked
        return _rewritten(df.withColumn(free, F.lit(None).cast(kind)), free, tries, key, text_col, count_col, spans_col)
    # the attempts of a text's own values travel with it, by the digest of the text
    named = df.select(F.md5(text_col).alias("digest"), F.col(text_col).alias("text")).filter("text IS NOT NULL")
    found = entities(named, "digest", "text").select("doc", "type", F.expr(_NORMAL).alias("value")).distinct()
    per = found.join(odd, ["type", "value"]).groupBy("doc").agg(F.collect_set(F.struct("type", "value", "attempt")).alias("own"))
    whole = df.select(F.struct(*(df[c] for c in df.columns)).alias("row"), F.md5(df[text_col]).alias("doc")).join(per, "doc", "left")
    whole = whole.select(*(F.col("row")[c].alias(c) for c in df.columns), F.coalesce("own", F.array().cast(kind)).alias(free))
    return _rewritten(whole, free, {}, key, text_col, count_col, spans_col)


def _rewritten(df: DataFrame, own_col: str, tries: dict, key: bytes, text_col: str, count_col: str, spans_col: str) -> DataFrame:
    from pyspark.sql import types as T

    sent = df.sparkSession.sparkContext.broadcast(tries)
    names = [c for c in df.columns if c not in (count_col, spans_col, own_col)]
    span = T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("stop", T.IntegerType()), T.StructField("type", T.StringType())]))
    schema = T.StructType([*(df.schema[c] for c in names), T.StructField(count_col, T.LongType()), T.StructField(spans_col, span)])
    place = names.index(text_col)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        detect, attempts = Detector(), sent.value
        for b in batches:
            for at in range(0, b.num_rows, CHUNK_DOCS):
                part = b.slice(at, CHUNK_DOCS)
                texts, spans = [], []
                for t, more in zip(part.column(place).to_pylist(), part.column(len(names)).to_pylist()):
                    found = detect(t) if t else []
                    spans.append([{"start": x[0], "stop": x[1], "type": x[2]} for x in found])
                    if found:
                        own = attempts if more is None else {(m["type"], m["value"]): m["attempt"] for m in more}
                        out, end = [], 0
                        for a, z, kind, value in found:
                            out += [t[end:a], surrogate(kind, value, key, own.get((kind, normal(kind, value)), 0))]
                            end = z
                        t = "".join(out) + t[end:]
                    texts.append(t)
                columns = [pa.array(texts, pa.string()) if i == place else part.column(i) for i in range(len(names))]
                yield pa.RecordBatch.from_arrays([*columns, pa.array([len(s) for s in spans], pa.int64()), pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32()), ("type", pa.string())])))], names=[*names, count_col, spans_col])

    return df.select(*names, own_col).mapInArrow(run, schema)
