"""PII: keyed, type-consistent surrogates.

Detected entities (mail addresses and their domains, phone numbers, card and bank account numbers, national ids of the form 3-2-4 digits, IPv4 and IPv6
addresses, access keys, secrets of four characters and more after password or token and a colon or equals sign, and names after a
title) get replacements from HMAC-SHA512 of a key, the type, the entity and an attempt number.
Letters stay letters of the same case and script (letters of other scripts than those below come from their own block of Unicode), digits
digits, separators stay. Cards keep issuer digit and check digit, bank accounts country and check digits, phones their country code, addresses
valid groups; a mail address has one surrogate in whatever case it is written, and one surrogate domain for each domain; names come
from lists by script and, where title or first name tell it, gender, and each part of a name is replaced by itself,
so "Mr John Smith" and "Mr Smith" stay one person, also where "John Smith" or "Smith" recur in the same text without the title.
Equal entities get equal surrogates in all documents.

Collision checks keep different entities apart: of the entities that draw one surrogate, and of those that draw some
original, only the smallest keeps or none, and the others draw again until no collision is left. Only these exceptions are carried
to the documents: in a broadcast up to max_broadcast of them, by a join beyond. Null stays null, an empty text empty. Equal rows get
equal results, an empty table gives no rows. Extra columns are kept, but for n_entities.
"""

from __future__ import annotations

import hashlib
import hmac
import re
from bisect import bisect_left
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import chunks, packed, table, written

#: Titles with their gender, and name lists by script and gender.
TITLES = {"Mr": "m", "Mrs": "f", "Ms": "f", "Miss": "f", "Dr": "", "Herr": "m", "Frau": "f", "Señor": "m", "Señora": "f", "Monsieur": "m", "Madame": "f", "Господин": "m", "Госпожа": "f", "Κύριος": "m", "Κυρία": "f"}
GIVEN = {
    ("latin", "m"): "James John Robert Michael William David Thomas Daniel Paul Mark George Peter Henry Hans Karl Luis Carlos Miguel Pierre Louis".split(),
    ("latin", "f"): "Mary Anna Laura Sarah Emma Julia Alice Clara Helen Ruth Grace Sofia Maria Carmen Elena Marie Claire Ingrid Greta Nina".split(),
    ("cyrillic", "m"): "Иван Пётр Сергей Павел Олег Борис Антон Игорь".split(),
    ("cyrillic", "f"): "Анна Ольга Ирина Мария Елена Вера Нина Дарья".split(),
    ("greek", "m"): "Γιώργος Νίκος Πέτρος Παύλος Ανδρέας Σπύρος".split(),
    ("greek", "f"): "Μαρία Ελένη Άννα Σοφία Κατερίνα Δήμητρα".split(),
}
ONSETS, CODAS = "Ab Bar Cal Dor El Far Gar Hol Ker Lan Mar Nor Pel Ros Sal Tor Ul Val Wes Yor".split(), "den ley ton ford wick mann berg son dale more well ham court field stone brook".split()
FAMILY = {"cyrillic": ("Бел Вол Гор Дор Зам Кор Лав Мир Нов Ор Пол Ром Сок Тур".split(), "ин ов ский енко ак ич".split()), "greek": ("Αλεξ Γεωργ Δημ Καρ Μαρ Νικ Παπ Στεφ".split(), "άκης ίδης όπουλος άτος".split())}
ALPHABETS = {"latin": "abcdefghijklmnopqrstuvwxyz", "cyrillic": "абвгдежзиклмнопрстуфхцчшэюя", "greek": "αβγδεζηθικλμνξοπρστυφχψω"}

#: Every pattern is bounded or starts at a boundary, so a scan takes time in proportion to the text.
PATTERN = re.compile(
    r"(?P<mail>(?<![\w.+-])[A-Za-z0-9_+][A-Za-z0-9._+-]{0,63}@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,24})"
    r"|(?P<account>(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9]))"
    r"|(?P<address6>(?<![\w:.])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![\w:]))"
    r"|(?P<national>(?<![\w.+-])\d{3}-\d{2}-\d{4}(?![\w-]))"
    r"|(?P<card>(?<![\d.-])\d{4}(?:[ -]?\d{4}){3}(?![\d-]))"
    r"|(?P<card2>(?<![\d.-])(?:\d{13,19}|\d{4}(?:[ -]\d{3,6}){2,4})(?![\d-]))"
    r"|(?P<address>(?<![\d.])(?:\d{1,3}\.){3}\d{1,3}(?![\d]))"
    r"|(?P<phone>(?<![\w+])\+?\d{1,3}[ .-]?\(\d{2,4}\)[ .-]?\d{3}[ .-]?\d{3,4}(?!\d))"
    r"|(?P<phone2>(?<![\w+.-])(?:\+?\d{1,3}[ .-])?(?:\(\d{3}\)[ .-]?|\d{3}[ .-])\d{3}[ .-]\d{4}(?!\d))"
    r"|(?P<phone3>(?<![\w+])\+\d(?:[ .-]?\d){7,14}(?!\d))"
    r"|(?P<access>\bAKIA[0-9A-Z]{16}\b)"
    r"|(?ai:password|token)['\"]?[ \t]*[:=]{1,2}>?[ \t]*['\"]?(?P<secret>(?:[^\s'\"]|['\"]+(?!['\"\s,;:.)\]}>/]|$)){4,})"
    r"|\b(?P<title>" + "|".join(sorted(TITLES, key=len, reverse=True)) + r")\.? (?P<name>[^\W\d_][\w'-]{1,39}(?: [^\W\d_a-zà-ÿа-я][\w'-]{1,39}){0,2})"
)


def script(text: str) -> str:
    """latin, greek or cyrillic; other if there are letters of none of them."""
    for c in text:
        if c.isalpha() and ord(c) > 0x52F and not ("Ḁ" <= c <= "῿"):
            return "other"
        if "Ͱ" <= c <= "Ͽ" or "ἀ" <= c <= "῿":
            return "greek"
        if "Ѐ" <= c <= "ӿ":
            return "cyrillic"
    return "latin"


def gender(given: str) -> str:
    return next((g for (_, g), names in GIVEN.items() if given in names), "")


DIGIT = re.compile(r"\d")
HINTS = ("@", "AKIA", *TITLES)
KEY_WORDS = ("password", "token")


def _titled(text: str):
    """(start, end, kind, entity) in order. The parts of a name are entities of kind given and a gender, or family.

    Every entity holds a digit, one of HINTS or, in any case, one of KEY_WORDS, so texts without any are not scanned further.
    """
    if not DIGIT.search(text) and not any(h in text for h in HINTS) and not any(h in low for low in [text.lower()] for h in KEY_WORDS):
        return
    start = 0
    while m := PATTERN.search(text, start):
        kind, start = m.lastgroup, m.end()
        if kind == "card2" and not (13 <= len(digits := re.sub(r"\D", "", m[kind])) <= 19 and _luhn(digits) == 0):
            start = m.start() + 1  # no card, but what it holds may be a phone number
        elif kind == "name":
            parts, sex, at = m["name"].split(" "), TITLES[m["title"]], m.start("name")
            if parts[0][0].islower():
                continue
            for k, part in enumerate(parts):
                first = k < len(parts) - 1
                yield at, at + len(part), f"given {sex or gender(part) or 'mf'[_number('', 'sex', part, 0) % 2]}" if first else "family", part
                at += len(part) + 1
        elif kind == "mail":
            middle = m.start() + m["mail"].index("@")
            yield m.start(), middle, "mail", m["mail"].lower()
            yield middle + 1, m.end(), "domain", m["mail"].partition("@")[2].lower()
        elif kind == "account" and not _account(m["account"]) or kind == "address6" and not DIGIT.search(m["address6"]):
            start = m.start() + 1
        else:
            yield *m.span(kind), kind.rstrip("236") + "6" * (kind == "address6"), m[kind]


def entities(text: str) -> list[tuple[int, int, str, str]]:
    """What _titled() finds, and the names among it wherever they recur in the text."""
    found = list(_titled(text))
    names = {e: k for _, _, k, e in found if k == "family" and len(e) > 2}
    if not names:
        return found
    given = {e: k for _, _, k, e in found if k.startswith("given")}
    taken, more = [(a, b) for a, b, _, _ in found], []
    starts = [a for a, _ in taken]
    for m in WORD.finditer(text):
        kind = names.get(m[0])
        if kind is None:
            continue
        if not _free(m.start(), m.end(), starts, taken):
            continue
        more.append((m.start(), m.end(), kind, m[0]))
        before = LAST_WORD.search(text, max(0, m.start() - 42), m.start())
        if before and before[1] in given and _free(before.start(1), before.end(1), starts, taken):
            more.append((before.start(1), before.end(1), given[before[1]], before[1]))
    return sorted({*found, *more})


WORD = re.compile(r"[^\W\d_][\w'-]*")
LAST_WORD = re.compile(r"(?<!\w)([^\W\d_][\w'-]{1,39}) \Z")


def _free(a: int, b: int, starts: list[int], taken: list[tuple[int, int]]) -> bool:
    i = bisect_left(starts, b) - 1
    return i < 0 or taken[i][1] <= a


def _account(text: str) -> bool:
    """Whether the check digits of a bank account number are right."""
    text = text.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in text[4:] + text[:4])) % 97 == 1


def _number(key: str, kind: str, entity: str, attempt: int) -> int:
    return int.from_bytes(hmac.new(key.encode(), f"{kind}\0{entity}\0{attempt}".encode(), hashlib.sha512).digest(), "big")


def _shaped(text: str, n: int, keep: int = 0) -> str:
    """text with other letters and digits; keep characters stay. Each n below _space(text) gives another one."""
    out = []
    for i, c in enumerate(text):
        alphabet = _alphabet(c)
        if i < keep or not (c.isdigit() or c.isalpha()):
            out.append(c)
        elif c.isdigit():
            n, d = divmod(n, 10)
            out.append(str(d))
        elif c.lower() in "abcdef" and all(x in "0123456789abcdefABCDEF" for x in text):
            n, d = divmod(n, 6)
            out.append("abcdef"[d].upper() if c.isupper() else "abcdef"[d])
        else:
            n, d = divmod(n, len(alphabet))
            out.append(alphabet[d].upper() if c.isupper() else alphabet[d])
    return "".join(out)


@cache
def _alphabet(c: str) -> str:
    """The letters that may stand for a letter: those of its script, or of its 64 neighbours in Unicode, lower-cased where there are cases."""
    known = ALPHABETS.get(script(c))
    if known:
        return known
    first = ord(c) & ~63
    near = {x.lower() for x in map(chr, range(first, first + 64)) if x.isalpha() and len(x.lower()) == 1}
    return "".join(sorted(near)) or c


#: Attempts that draw at random; those beyond count through the values that the format has, and then through longer ones.
DRAWS = 8
MOST = 1 << 30


def _space(text: str) -> int:
    """How many values _shaped has for a text, MOST at most."""
    size, hexadecimal = 1, all(x in "0123456789abcdefABCDEF" for x in text)
    for c in text:
        size *= 10 if c.isdigit() else 1 if not c.isalpha() else 6 if hexadecimal and c.lower() in "abcdef" else len(_alphabet(c))
        if size > MOST:
            return MOST
    return size


def _lettered(text: str) -> str:
    """The text, or as many letters if it has no letter and digit to replace."""
    return text if any(c.isalpha() or c.isdigit() for c in text) else "z" * max(1, len(text))


def _counted(key: str, kind: str, entity: str, text: str, attempt: int) -> str:
    """A replacement for text, a mail's local part or a secret: at random, then the next ones after a random one, then with letters added."""
    text = _lettered(text)
    if attempt < DRAWS:
        return _shaped(text, _number(key, kind, entity, attempt))
    offset, start = attempt - DRAWS, _number(key, kind, entity, DRAWS)
    while offset >= _space(text):
        offset -= _space(text)
        text += "z"
    return _shaped(text, (start + offset) % _space(text) if _space(text) < MOST else start + offset)


def _lap(kind: str, entity: str, attempt: int) -> int:
    """The first attempt after this one that has a longer value."""
    text, end = _lettered(_varying(kind, entity)[0]), DRAWS
    while end <= attempt:
        end += _space(text)
        text += "z"
    return end


def _varying(kind: str, entity: str) -> tuple[str, str]:
    """The part of an entity that a surrogate replaces, and the rest: the local part of a mail address, a domain without its last name."""
    if kind == "mail":
        local, at, domain = entity.partition("@")
        return local, at + domain
    if kind == "domain":
        host, dot, top = entity.rpartition(".")
        return host, dot + top
    return entity, ""


def _pool(kind: str, value: str) -> str:
    """Equal for all values that one format has: letters and digits of the part that varies as classes."""
    head, rest = _varying(kind, value)
    last = lambda c: _alphabet(c)[-1]
    return "".join("0" if c.isdigit() else (last(c).upper() if c.isupper() else last(c)) if c.isalpha() else c for c in head) + rest


def _luhn(digits: str) -> int:
    return sum(sum(divmod(2 * int(c), 10)) if i % 2 else int(c) for i, c in enumerate(reversed(digits))) % 10


def _country(phone: str) -> int:
    """Length of the part of a phone number that stays: the country code, as far as it is marked or told by its first digits."""
    if "(" in phone:
        return phone.index("(")
    if m := re.match(r"\+?\d{1,3}(?=[ .-]\d{3}[ .-]\d{3}[ .-]\d{4}$)", phone):
        return m.end()
    return 1 + (1 if phone[1] in "17" else 2 if phone[1:3] in TWO_DIGITS else 3) if phone[0] == "+" else 0


#: The country codes of two digits; those that begin with 1 or 7 have one, all others three.
TWO_DIGITS = "20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98".split()


def surrogate(key: str, kind: str, entity: str, attempt: int = 0) -> str:
    n = _number(key, kind, entity, attempt)
    if kind in ("mail", "domain"):  # a mail address with its own domain: the two parts are replaced one by one
        part, rest = _varying(kind, entity)
        return _counted(key, kind, entity, part, attempt) + rest
    if kind == "account":
        body = _shaped(entity[4:], n)
        rest = int("".join(str(int(c, 36)) for c in body.replace(" ", "") + entity[:2] + "00")) % 97
        return f"{entity[:2]}{98 - rest:02d}{body}"
    if kind == "address6":
        return "".join(f"{1 + (n >> 16 * i) % 0xFFFF:x}" if g not in (":", "") else g for i, g in enumerate(re.split("(:)", entity)))
    if kind == "card":
        out = _shaped(entity, n, 1)
        if _luhn(re.sub(r"\D", "", entity)) == 0:
            out = next(x for d in range(10) if _luhn(re.sub(r"\D", "", x := out[:-1] + str(d))) == 0)
        return out
    if kind == "address":
        return ".".join(str(1 + (n >> 16 * i) % 254) for i in range(4))
    if kind == "phone":
        return _shaped(entity, n, _country(entity))
    if kind == "access":
        return entity[:4] + "".join("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"[(n >> 5 * i) % 32] for i in range(len(entity) - 4))
    if kind.startswith("given") or kind == "family":
        s = script(entity)
        if s == "other":
            return _counted(key, kind, entity, entity, attempt)
        more = _shaped(ALPHABETS[s][-1] * (attempt // 4), n >> 128)
        if kind == "family":
            a, b = FAMILY.get(s, (ONSETS, CODAS))
            return a[n % len(a)] + b[(n >> 64) % len(b)] + more
        names = GIVEN[s, kind[-1]]
        return names[n % len(names)] + ("" if attempt < 4 else "-" + names[(n >> 64) % len(names)] + ("-" + more.capitalize() if attempt >= 8 else ""))
    return _counted(key, kind, entity, entity, attempt)


def _cased(new: str, old: str) -> str:
    """new with the capitals of old, letter by letter; all capitals beyond its end if old has no small letter."""
    loud = old.isupper()
    return "".join(c.upper() if (old[i].isupper() if i < len(old) else loud) else c for i, c in enumerate(new))


def distinct_entities(docs: DataFrame) -> DataFrame:
    def run(batches):
        for batch in chunks(batches, 0):
            found = sorted({(k, e) for text in batch.column(0).to_pylist() if text for _, _, k, e in entities(text)})
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.string()) for i in (0, 1)], names=["kind", "entity"])

    return docs.select("text").mapInArrow(run, "kind string, entity string").distinct()


def drawn(rows: DataFrame, key: str) -> DataFrame:
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([surrogate(key, *x) for x in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True)], pa.string())], names=["kind", "entity", "attempt", "surrogate"])

    return rows.mapInArrow(run, "kind string, entity string, attempt int, surrogate string")


def _next_free(pending: DataFrame, taken: DataFrame, key: str) -> DataFrame:
    """pending with the next attempts that give free values, in formats whose values random draws no longer find: pools so full are small, one task walks each."""
    def with_pool(rows):
        def run(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([*b.columns, pa.array([_pool(k, x) for k, x in zip(b.column(0).to_pylist(), b.column(b.num_columns - 1).to_pylist(), strict=True)], pa.string())], names=[*b.schema.names, "pool"])

        return rows.mapInArrow(run, T.StructType([*rows.schema.fields, T.StructField("pool", T.StringType())]))

    def walk(rows, used):
        import pandas as pd

        used, out = set(used["surrogate"]), []
        for _, entity, kind, attempt in sorted((_space(_lettered(_varying(k, e)[0])), e, k, a) for k, e, a in zip(rows["kind"], rows["entity"], rows["attempt"], strict=True)):
            end = _lap(kind, entity, attempt)
            attempt = next((a for a in range(attempt, end) if (new := surrogate(key, kind, entity, a)) not in used and new != entity), end)
            used.add(surrogate(key, kind, entity, attempt))
            out.append((kind, entity, attempt))
        return pd.DataFrame(out, columns=["kind", "entity", "attempt"])

    asked = written(with_pool(drawn(pending, key)), "asked", few=True)
    there = with_pool(taken.join(asked.select("kind").distinct(), "kind", "left_semi").select("kind", "surrogate")).join(asked.select("kind", "pool").distinct(), ["kind", "pool"], "left_semi")
    return asked.groupBy("kind", "pool").cogroup(there.groupBy("kind", "pool")).applyInPandas(walk, "kind string, entity string, attempt int")


def assign(found: DataFrame, key: str) -> DataFrame:
    """(kind, entity, attempt, surrogate): no two entities of a kind share a surrogate, and no surrogate is an original of its kind (mail addresses, whose domains are replaced by themselves: not its own).

    It ends for any number of entities: names grow with the attempt, mails, domains, secrets and national ids take the next free value after DRAWS attempts, all others have 10^9 values and more.
    """
    found = written(found, "entities", few=True)
    # mail addresses change their domain too, so only an address' own local part is none for it
    originals = found.filter("kind <> 'mail'").select("kind", F.col("entity").alias("surrogate"))
    pending, settled, attempts = found.withColumn("attempt", F.lit(0)), None, 0
    while True:
        counted = F.col("kind").isin("mail", "domain", "secret", "national")
        if attempts >= DRAWS and pending.filter(counted).first() is not None:
            pending = written(_next_free(pending.filter(counted), originals.unionByName(settled.select("kind", "surrogate")), key).unionByName(pending.filter(~counted)), "next", few=True)
        draws = written(drawn(pending, key), "draws", few=True)
        free = draws.filter("surrogate <> entity").join(originals, ["kind", "surrogate"], "left_anti")
        if settled is not None:
            free = free.join(settled.select("kind", "surrogate"), ["kind", "surrogate"], "left_anti")
        won = free.groupBy("kind", "surrogate").agg(F.min("entity").alias("entity"), F.min_by("attempt", "entity").alias("attempt")).select("kind", "entity", "attempt", "surrogate")
        settled = written(won if settled is None else settled.unionByName(won), "settled", few=True)
        pending = written(draws.join(settled.select("kind", "entity"), ["kind", "entity"], "left_anti").select("kind", "entity", (F.col("attempt") + 1).alias("attempt")), "pending", few=True)
        attempts += 1
        if pending.first() is None:
            return settled


def pseudonymise(docs: DataFrame, key: str, max_broadcast: int = 100_000) -> DataFrame:
    """docs with surrogates in text, and n_entities."""
    spark = docs.sparkSession
    again = written(assign(distinct_entities(docs), key).filter("attempt > 0").select("kind", "entity", "attempt"), "exceptions", few=True)
    n = again.count()
    whole, docs = docs, packed(docs, "text")
    rows = docs.withColumn("pii_again", F.lit(None).cast("array<struct<kind:string,entity:string,attempt:int>>"))
    attempts = {}
    if n and n <= max_broadcast:
        attempts = {(r["kind"], r["entity"]): r["attempt"] for r in again.collect()}
    elif n:
        def listed(batches):
            for batch in chunks(batches, 1):
                out = sorted({(k, kind, e) for k, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) if text for _, _, kind, e in entities(text)})
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int64()), *(pa.array([x[i] for x in out], pa.string()) for i in (1, 2))], names=["pii_row", "kind", "entity"])

        keyed = docs.withColumn("pii_row", F.xxhash64("text"))
        mine = keyed.select("pii_row", "text").mapInArrow(listed, "pii_row long, kind string, entity string").distinct().join(again, ["kind", "entity"])
        rows = keyed.join(mine.groupBy("pii_row").agg(F.collect_list(F.struct("kind", "entity", "attempt")).alias("pii_again")), "pii_row", "left").drop("pii_row")
    shared = spark.sparkContext.broadcast(attempts)
    columns = docs.columns

    def run(batches):
        for batch in chunks(batches, columns.index("text")):
            texts, counts = [], []
            for text, own in zip(batch.column(columns.index("text")).to_pylist(), batch.column(batch.schema.names.index("pii_again")).to_pylist(), strict=True):
                known = {(x["kind"], x["entity"]): x["attempt"] for x in own} if own else shared.value
                parts, at, n_found = [], 0, 0
                for a, b, kind, entity in entities(text or ""):
                    new = surrogate(key, kind, entity, known.get((kind, entity), 0))
                    if kind in ("mail", "domain"):
                        new = _cased(new.partition("@")[0], text[a:b])
                    parts += [text[at:a], new]
                    at, n_found = b, n_found + (kind != "domain")
                texts.append(text if not n_found else "".join([*parts, text[at:]]))
                counts.append(n_found)
            yield pa.RecordBatch.from_arrays([*(pa.array(texts, pa.string()) if c == "text" else batch.column(i) for i, c in enumerate(columns)), pa.array(counts, pa.int64())], names=[*columns, "n_entities"])

    out = rows.select(*columns, "pii_again").mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField("n_entities", T.LongType())]))
    out = out.select(F.col("own").withField("text", F.col("text")).alias("own"), "n_entities")
    return out.select(*[F.col(f"own.`{c}`") for c in whole.columns if c != "n_entities"], "n_entities")


def op2_surrogates(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pseudonymise(docs, "a key for tests; give your own").select("doc_id", "n_entities", F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256"))
