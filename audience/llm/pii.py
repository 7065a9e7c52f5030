"""Personal data: entities are found and replaced by keyed surrogates of the same type, format, script and gender.

A surrogate depends on the key, the entity's kind and its canonical form alone, so an entity gets the same one
wherever it stands and however it is written. Distinct entities must have distinct surrogates, and no surrogate
may be an entity that the corpus has: the distinct entities of the corpus are checked for that, and those that
clash draw again until none does. Each further draw of a name, address or secret is from a larger space, and from
the GROW-th on those of all kinds are, so however many entities there are, few rounds are needed. Only entities
that had to draw again need to be known when texts are rewritten.

Found: mail and IP addresses, telephone numbers (international, or with brackets or separators), payment cards,
IBANs, social security numbers with separators, keys, tokens and passwords, and names of which some mention in the
same text stands after a title, in any letter case but all lower. Not found: names never titled, nicknames, street
addresses, dates of birth, passport numbers, and numbers of ten or nine digits without any separator.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from audience.llm.common import batch, forget, free_name, materialize, ship, table

#: A stand-in; give your own secret key in production.
DEFAULT_KEY = b"replace this key"
#: Entities that drew again and are sent to all tasks at most; more are joined to their documents instead.
MOST_BROADCAST = 50_000
#: Draw from which formats of a fixed length are left for longer ones.
GROW = 6

# Titles and the gender that they tell.
TITLES = {"Mr": "m", "Mister": "m", "Sir": "m", "Herr": "m", "Herrn": "m", "Monsieur": "m", "Sr": "m", "Señor": "m", "Don": "m", "Господин": "m", "Mrs": "f", "Ms": "f", "Miss": "f", "Madam": "f", "Frau": "f", "Mme": "f", "Mlle": "f", "Madame": "f", "Sra": "f", "Señora": "f", "Srta": "f", "Doña": "f", "Госпожа": "f", "Dr": "n", "Prof": "n"}

_PATTERNS = [
    ("secret", re.compile(r"(?i)\b(?:password|passwd|pwd|passphrase|token|secret|api[_-]?key|access[_-]?key|auth[_-]?key)\b\W{0,3}[:=]\s*[\"']?([A-Za-z0-9+/=_~\-]{6,}(?:\.[A-Za-z0-9+/=_~\-]+)*)"), ("=", ":")),
    ("key", re.compile(r"(?<![A-Za-z0-9])(?:AKIA|ASIA)[0-9A-Z]{12,}(?![A-Za-z0-9])"), ("AKIA", "ASIA")),
    ("secret", re.compile(r"(?<![A-Za-z0-9])(?:gh[opsu]_|sk-|pk-|xox[abp]-|eyJ)[A-Za-z0-9_.\-]{16,}"), ("_", "-", "eyJ")),
    ("secret", re.compile(r"(?<![0-9A-Za-z])(?=[0-9a-fA-F]*[0-9])(?=[0-9]*[a-fA-F])[0-9a-fA-F]{32,}(?![0-9A-Za-z])"), None),
    ("email", re.compile(r"(?<![\w.%+\-])[\w%+\-]+(?:\.[\w%+\-]+)*@[A-Za-z0-9\-]+(?:\.[A-Za-z0-9\-]+)*\.[A-Za-z]{2,}(?![A-Za-z0-9])"), ("@",)),
    ("ip6", re.compile(r"(?<![\w:])(?:[0-9a-fA-F]{1,4}:){7}[0-9a-fA-F]{1,4}(?![\w:])"), (":",)),
    ("ip6", re.compile(r"(?<![\w:])(?=(?::*[0-9a-fA-F]){4})(?=[0-9a-fA-F:]*\d)(?:[0-9a-fA-F]{1,4}(?::[0-9a-fA-F]{1,4}){0,5})?::(?:[0-9a-fA-F]{1,4}(?::[0-9a-fA-F]{1,4}){0,5})?(?![\w:])"), ("::",)),
    ("ip", re.compile(r"(?<![\w.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?!\w|\.\d)"), (".",)),
    ("iban", re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"), None),
    ("card", re.compile(r"(?<![\w.+\-])(?:\d{4}([ \-])\d{4}\1\d{4}\1\d{4}|\d{4}([ \-])\d{6}\2\d{5}|\d{13,19})(?!\w)"), None),
    ("ssn", re.compile(r"(?<![\w.\-])(?<!\d )\d{3}([ \-])\d{2}\1\d{4}(?![\w\-])(?! \d)"), (" ", "-")),
    ("phone", re.compile(r"(?<![\w.])(?:\+\d{1,3}[ .\-]?(?:\(\d{1,5}\)[ .\-]?)?\d{1,5}(?:[ .\-/]?\d{2,5}){1,4}|\(\d{2,5}\)[ .\-]?\d{3,4}[ .\-]?\d{3,5}|\d{3}[.\-]\d{3}[.\-]\d{4}|(?<!\d )\d{3} \d{3} \d{4}(?! ?\d))(?![\w])"), None),
]
_DIGIT = re.compile(r"\d").search
_TITLE = {w: g for t, g in TITLES.items() for w in (t, t.upper())}
_TITLES = "|".join(sorted(_TITLE, key=len, reverse=True))
_WORD = r"[^\W\d_a-z][\w'’\-]*[^\W\d_]"
_NAME = re.compile(rf"(?<!\w)({_TITLES})\.? ((?:(?:{_WORD}|[^\W\d_a-z]\.) ){{0,2}}{_WORD})(?!\w)")
_TITLED = re.compile(rf"(?<!\w)(?:{_TITLES})\.? [^\W\d_a-z]").search


_POSSESSIVE = re.compile(r"(?<=\w\w)['’][sS]$")


def settled(kinds) -> str:
    """One kind of the kinds of one name: its gender where the titles agree on it, else neutral."""
    genders = set(kinds) - {"given_n"}
    return min(kinds) if len(set(kinds)) == 1 else "surname" if "surname" in genders else genders.pop() if len(genders) == 1 else "given_n"


def _mentions(text: str, names: list[tuple[int, int, str, str]]) -> list[tuple[int, int, str, str]]:
    """The names after titles and every bare mention of them; a part of a name has one kind in the text."""
    if not names:
        return []
    kinds, role = {}, {}
    for _, _, kind, name in names:
        role.setdefault(name, kind[:5])
        kinds.setdefault((name, kind[:5]), set()).add(kind)
    kinds = {k: settled(v) for k, v in kinds.items()}
    out = [(a, z, kinds[name, kind[:5]], name) for a, z, kind, name in names]
    known = {(a, z) for a, z, *_ in names}
    written = {text[a:z].lower() for a, z, *_ in names}
    for m in re.finditer(rf"(?<!\w)(?:{'|'.join(map(re.escape, sorted(written, key=lambda w: (-len(w), w))))})(?!\w)", text, re.I):
        name = canonical("surname", m[0])
        if name in role and not m[0][0].islower() and m.span() not in known:
            out.append((*m.span(), kinds[name, role[name]], name))
    return out


def find(text: str | None) -> list[tuple[int, int, str, str]]:
    """(start, end, kind, canonical form) of the entities of a text: in order, none overlapping another."""
    found = []
    if not text:
        return found
    digits = _DIGIT(text) is not None
    for kind, pattern, needs in _PATTERNS:
        if (kind == "secret" or digits or kind == "email") and (needs is None or any(n in text for n in needs)):
            for m in pattern.finditer(text):
                a, z = m.span(1) if kind == "secret" and m.lastindex else m.span()
                # after a colon, a word without digits and quotes is prose
                if kind != "secret" or m.lastindex is None or any(c.isdigit() for c in m[1]) or m[0][-len(m[1]) - 1] in "\"'=":
                    found.append((a, z, kind, canonical(kind, text[a:z])))
    if _TITLED(text):
        names = []
        for m in _NAME.finditer(text):
            words = m[2].split(" ")
            if m[1].isupper() and len(m[1]) > 1 and m[2].isupper():  # in a line of capitals, two words are a name at most
                words = words[:2]
            at = m.start(2)
            for k, w in enumerate(words):
                if w.endswith("."):  # an initial stays
                    at += len(w) + 1
                    continue
                name = _POSSESSIVE.sub("", w)
                kind = "surname" if k == len(words) - 1 else f"given_{_TITLE[m[1]]}"
                if _TITLE[m[1]] == "f" and kind == "surname" and script(w) == "CYRILLIC":
                    kind = "surname_f"
                names.append((at, at + len(name), kind, canonical(kind, name)))
                at += len(w) + 1
        found += _mentions(text, names)
    found.sort(key=lambda x: (x[0], -x[1]))
    out, end = [], 0
    for x in found:
        if x[0] >= end:
            out.append(x)
            end = x[1]
    return out


def canonical(kind: str, written: str) -> str:
    """What all writings of one entity have in common."""
    if kind in ("card", "ssn", "phone"):
        return ("+" if written.startswith("+") else "") + "".join(c for c in written if c.isdigit())
    if kind == "iban":
        return written.replace(" ", "")
    if kind in ("email", "ip6") or kind.startswith(("given", "surname")):
        return unicodedata.normalize("NFC", written).lower()
    return written


def script(word: str) -> str:
    """The Unicode script of a word's first letter, as far as its name tells."""
    return next((unicodedata.name(c, "LATIN").split(" ")[0] for c in word if c.isalpha()), "LATIN")


class Surrogates:
    """Keyed replacements; draw n of an entity is another one than draw n + 1."""

    def __init__(self, key: bytes = DEFAULT_KEY):
        self.key = hashlib.sha256(key).digest()

    def stream(self, *parts) -> int:
        return int.from_bytes(hashlib.blake2b("\x1f".join(map(str, parts)).encode("utf-8", "surrogatepass"), key=self.key, digest_size=64).digest(), "big")

    def digits(self, number: str, tweak: str) -> str:
        """A keyed permutation of the numbers of one length: rounds of mixing one half into the other."""
        n = len(number)
        if n < 2:
            return str((int(number or 0) + self.stream("one", tweak) % 9 + 1) % 10) if number else ""
        u = n // 2
        a, b, size = int(number[:u]), int(number[u:]), [10**u, 10 ** (n - u)]
        for r in range(8):
            if r % 2:
                b = (b + self.stream(tweak, n, r, a)) % size[1]
            else:
                a = (a + self.stream(tweak, n, r, b)) % size[0]
        return f"{a:0{u}d}{b:0{n - u}d}"

    def shaped(self, text: str, tweak: str, digits: str = "0123456789", lower: str = "abcdefghijklmnopqrstuvwxyz", upper: str = "ABCDEFGHIJKLMNOPQRSTUVWXYZ") -> str:
        """Other characters of the same classes in the same places."""
        out = []
        for at in range(0, len(text), 64):
            x = self.stream(tweak, text, at)
            for c in text[at : at + 64]:
                pool = digits if c.isdigit() else lower if c.islower() else upper if c.isupper() else None
                if pool:
                    x, k = divmod(x, len(pool))
                    c = pool[k]
                out.append(c)
        return "".join(out)

    def name(self, kind: str, word: str, tweak: str, more: int = 0) -> str:
        """A made-up name of the same script, with an ending of the same gender; `more` syllables than usual."""
        x = self.stream(tweak, kind, word)
        if script(word) == "CYRILLIC":
            starts, vowels, ends = "бвгдклмнпрст", "аеиоу", {"m": ["ан", "ил", "ор"], "f": ["ана", "ина", "ия"], "s": ["ов", "ин", "енко"], "g": ["ова", "ина", "ская"], "n": ["ен", "ис"]}
        elif script(word) == "GREEK":
            starts, vowels, ends = "βγδζκλμνπρστφ", "αεηιου", {"m": ["ος", "ας", "ης"], "f": ["α", "η", "ία"], "s": ["ου", "ιδης", "ακης"], "g": ["ου"], "n": ["ι"]}
        elif script(word) in ("CJK", "HIRAGANA", "KATAKANA", "HANGUL"):
            base, size = {"CJK": (0x4E00, 5000), "HIRAGANA": (0x3042, 80), "KATAKANA": (0x30A2, 80), "HANGUL": (0xAC00, 11172)}[script(word)]
            return "".join(chr(base + (x >> 16 * k) % size) for k in range(max(2, len(word)) + more))
        else:
            starts, vowels, ends = "bdfgklmnprstvw", "aeiou", {"m": ["us", "rik", "ton", "bert"], "f": ["ia", "ella", "ine", "ara"], "s": ["er", "man", "son", "ley", "ard"], "g": ["er", "man"], "n": ["en", "is"]}
        out = ""
        for _ in range((3 if kind.startswith("given") else 4) + more):
            x, k = divmod(x, len(starts) * len(vowels))
            out += starts[k // len(vowels)] + vowels[k % len(vowels)]
        group = ends["g" if kind == "surname_f" else "s" if kind == "surname" else kind[-1]]
        return out + group[x % len(group)]

    def draw(self, kind: str, entity: str, n: int) -> str:
        """The n-th surrogate of an entity, in canonical form."""
        tweak, longer = f"{kind}/{n}", max(0, n - GROW + 1)
        tail = "".join(str(self.stream(tweak, entity, k) % 10) for k in range(longer))
        if kind == "card":
            luhn = _luhn(entity) == 0
            body = entity[0] + self.digits(entity[1:-1], f"{tweak}/{entity[0]}/{luhn}") + tail
            return body + (str((10 - _luhn(body + "0")) % 10) if luhn else self._off(body, entity))
        if kind == "ssn":
            return self.digits(entity, tweak) + tail
        if kind == "phone":
            keep = len(entity) - 10 if entity.startswith("+") and len(entity) > 10 else 1 if entity.startswith("+") else 0
            return entity[:keep] + self.digits(entity[keep:], f"{tweak}/{entity[:keep]}") + tail
        if kind == "ip":
            return self.address(entity, tweak) if not longer else ":".join(f"{(self.stream(tweak, entity) >> 16 * k) % 65536:04x}" for k in range(8))
        if kind == "ip6":
            wide = re.sub("[0-9a-f]+", lambda m: m[0].rjust(4, "1"), entity) if n else entity
            return self.shaped(wide.replace(":", "\x00"), f"{tweak}/{entity}", "0123456789", "abcdef", "ABCDEF").replace("\x00", ":")
        if kind == "email":
            local, _, domain = entity.rpartition("@")
            first = domain.split(".")[0]
            x = self.stream(tweak, entity)
            return f"{self.shaped(local + 'a' * n, f'{tweak}/{domain}')}@{self.shaped(first, f'{tweak}/{entity}')}.example.{('com', 'org', 'net')[x % 3]}"
        if kind == "key":
            return entity[:4] + self.shaped(entity[4:] + "A" * n, tweak)
        if kind == "iban":
            return entity[:2] + self.shaped(entity[2:] + "0" * longer, tweak)
        if kind == "secret":
            only_hex = all(c in "0123456789abcdefABCDEF" for c in entity)
            return self.shaped(entity + "0" * n, tweak, "0123456789", "abcdef", "ABCDEF") if only_hex else self.shaped(entity + "a" * n, tweak)
        return self.name(kind, entity, tweak, n)

    def address(self, entity: str, tweak: str) -> str:
        """A keyed permutation of the IP addresses, walked on until it leads to one that a host can have."""
        parts = list(map(int, entity.split(".")))
        a, b = parts[0] << 8 | parts[1], parts[2] << 8 | parts[3]
        while True:
            for r in range(0, 8, 2):
                a = (a + self.stream(tweak, r, b)) % 65536
                b = (b + self.stream(tweak, r + 1, a)) % 65536
            if a >> 8 not in (0, 127):
                return f"{a >> 8}.{a & 255}.{b >> 8}.{b & 255}"

    @staticmethod
    def _off(body: str, entity: str) -> str:
        """A last digit that leaves the number as invalid as the entity is."""
        right = (10 - _luhn(body + "0")) % 10
        off = (int(entity[-1]) - (10 - _luhn(entity[:-1] + "0"))) % 10
        return str((right + (off or 1)) % 10)

    def written(self, kind: str, surrogate: str, like: str) -> str:
        """A surrogate in the format of what it replaces: separators, letter case."""
        if kind in ("card", "ssn", "phone", "iban"):
            rest = iter(surrogate.removeprefix("+") if kind != "iban" else surrogate)
            return "".join(next(rest, "") if (c.isdigit() or kind == "iban" and c != " ") else c for c in like) + "".join(rest)
        if kind.startswith(("given", "surname")):
            return surrogate.upper() if like.isupper() and len(like) > 1 else surrogate.capitalize()
        return surrogate.upper() if kind in ("email", "ip6") and like.isupper() else surrogate


def _luhn(number: str) -> int:
    total = 0
    for k, c in enumerate(reversed(number)):
        d = int(c) * (1 + k % 2)
        total += d - 9 * (d > 9)
    return total % 10


def rewrite(text: str | None, own: Surrogates, again: dict) -> tuple[str | None, list[tuple[int, int, str, str]]]:
    """The text with its entities replaced, and (start, end, kind, surrogate) of each in the new text."""
    if not (found := find(text)):
        return text, []
    out, spans, at, size = [], [], 0, 0
    for a, z, kind, entity in found:
        n, kind = again.get((kind, entity), (0, kind))
        new = own.written(kind, own.draw(kind, entity, n), text[a:z])
        size += a - at
        out += [text[at:a], new]
        spans.append((size, size + len(new), kind, new))
        size += len(new)
        at = z
    out.append(text[at:])
    return "".join(out), spans


def _entities(batches):
    schema = pa.schema([("row_key", pa.int64()), ("kind", pa.string()), ("entity", pa.string())])
    for b in batches:
        rows = [(k, *e) for k, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()) for e in dict.fromkeys(x[2:] for x in find(t))]
        if rows:
            yield batch(schema, *zip(*rows))


def entities(docs: DataFrame, key_col: str | None = None, text_col: str = "text") -> DataFrame:
    """(row_key, kind, entity) of every entity of every row, once a row; row_key is null without key_col."""
    ship(docs.sparkSession)
    key = F.col(key_col) if key_col else F.lit(None)
    return docs.select(key.cast("bigint").alias("row_key"), F.col(text_col).cast("string").alias("text")).mapInArrow(_entities, "row_key bigint, kind string, entity string")


def redraws(docs: DataFrame, key: bytes = DEFAULT_KEY, text_col: str = "text") -> DataFrame:
    """(kind, entity, n, drawn_as) of the entities whose first surrogate clashes (they take draw n > 0) or whose kind the corpus settles.

    A name has one kind in all texts (see settled), so that it is drawn once whatever titles it comes with.
    All entities end with distinct surrogates, of whatever kinds they are, none of which is an entity of the corpus.
    Of two that clash, the one with the earlier draw, then the smaller, keeps what it has; a redraw yields to all that stand.
    """
    own = Surrogates(key)

    @F.pandas_udf("string")
    def drawn(kind: pd.Series, entity: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series([own.draw(*x) for x in zip(kind, entity, n)], dtype=object)

    seen = materialize(entities(docs, None, text_col).select("kind", "entity").distinct())
    group = F.when(F.col("kind").startswith("given"), "given").when(F.col("kind").startswith("surname"), "surname").otherwise(F.col("kind"))
    genders = F.array_remove(F.collect_set("kind"), "given_n")
    one = F.when(F.count("*") == 1, F.min("kind")).when(F.col("grp") == "surname", "surname").when(F.size(genders) == 1, genders[0]).otherwise("given_n")
    kinds = seen.withColumn("grp", group).groupBy("grp", "entity").agg(F.collect_set("kind").alias("kinds"), one.alias("drawn_as"))
    kinds = materialize(kinds)
    every = kinds.select(F.col("drawn_as").alias("kind"), "entity")
    spark = docs.sparkSession
    tasks = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    draw = lambda rows: rows.repartition(tasks, "entity").withColumn("surrogate", drawn("kind", "entity", "n"))  # noqa: E731  few bytes, much to compute
    now = materialize(draw(every.withColumn("n", F.lit(0))))
    names = every.select(F.col("entity").alias("surrogate"), F.lit(True).alias("taken")).distinct()
    while True:  # ends: from draw to draw there is more to draw from
        first = now.groupBy("surrogate").agg(F.min(F.struct("n", "kind", "entity")).alias("first"), F.count("*").alias("rows"))
        marked = now.join(first, "surrogate").join(names, "surrogate", "left")
        clash = F.coalesce("taken", F.lit(False)) | ((F.col("rows") > 1) & ((F.col("first.entity") != F.col("entity")) | (F.col("first.kind") != F.col("kind"))))
        marked = materialize(marked.select("kind", "entity", "n", "surrogate", clash.alias("clash")))
        if not marked.where("clash").limit(1).count():
            forget(spark, marked)
            break
        redrawn = draw(marked.where("clash").select("kind", "entity", F.col("n") + 1).toDF("kind", "entity", "n"))
        new = materialize(marked.where("not clash").drop("clash").unionByName(redrawn))
        forget(spark, marked)
        forget(spark, now)
        now = new
    mixed = kinds.select(F.explode("kinds").alias("kind"), "entity", "drawn_as")
    drawn_as = mixed.join(now.select(F.col("kind").alias("drawn_as"), "entity", "n"), ["drawn_as", "entity"])
    return drawn_as.where("n > 0 OR kind <> drawn_as").select("kind", "entity", "n", "drawn_as")


class _Rewrite:
    def __init__(self, own, text_col, again, again_col, spans_col):
        self.own, self.text_col, self.again, self.again_col, self.spans_col = own, text_col, again, again_col, spans_col

    def __call__(self, batches):
        own = self.own
        for b in batches:
            names = [n for n in b.schema.names if n != self.again_col]
            texts, spans = [], []
            more = b.column(b.schema.get_field_index(self.again_col)).to_pylist() if self.again_col else None
            for k, t in enumerate(b.column(b.schema.get_field_index(self.text_col)).to_pylist()):
                again = self.again if more is None else {(x["kind"], x["entity"]): (x["n"], x["drawn_as"]) for x in more[k] or ()}
                new, found = rewrite(t, own, again)
                texts.append(new)
                spans.append([dict(zip(("start", "end", "kind", "surrogate"), s)) for s in found])
            columns = [pa.array(texts, pa.string()) if n == self.text_col else b.column(b.schema.get_field_index(n)) for n in names]
            kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("kind", pa.string()), ("surrogate", pa.string())]))
            yield pa.RecordBatch.from_arrays([*columns, pa.array(spans, kind)], names=[*names, self.spans_col])


def replace(docs: DataFrame, key: bytes = DEFAULT_KEY, text_col: str = "text", spans: str = "entities", most_broadcast: int = MOST_BROADCAST) -> DataFrame:
    """docs with entities of the text replaced, and a further column of (start, end, kind, surrogate) in the new text.

    Null texts stay null, empty ones empty; rows, their order and other columns stay as they are. Originals are
    never part of the result.
    """
    ship(docs.sparkSession)
    spans = free_name(docs, spans)
    again = redraws(docs, key, text_col)
    few = again.limit(most_broadcast + 1).collect()
    shape = "array<struct<start:int,end:int,kind:string,surrogate:string>>"
    if len(few) <= most_broadcast:
        return docs.mapInArrow(_Rewrite(Surrogates(key), text_col, {(r.kind, r.entity): (r.n, r.drawn_as) for r in few}, None, spans), docs.withColumn(spans, F.lit(None).cast(shape)).schema)
    row, more = free_name(docs, "row_key"), free_name(docs, "again")
    numbered = materialize(docs.withColumn(row, F.monotonically_increasing_id()))
    own = entities(numbered, row, text_col).join(again, ["kind", "entity"]).groupBy(F.col("row_key").alias(row)).agg(F.collect_list(F.struct("kind", "entity", "n", "drawn_as")).alias(more))
    return numbered.join(own, row, "left").drop(row).mapInArrow(_Rewrite(Surrogates(key), text_col, {}, more, spans), docs.withColumn(spans, F.lit(None).cast(shape)).schema)


def replace_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: texts get surrogates; n_chars follows the text."""
    out = replace(docs, spans="_entities").select(*docs.columns)
    return out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def op4_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's text with surrogates, and where they stand."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return replace(docs).select("doc_id", "text", F.size("entities").alias("n_entities"), "entities")
