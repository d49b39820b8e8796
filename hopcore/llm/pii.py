"""Format-preserving Feistel pseudonyms for validated numbers, dates, addresses and mail names.

Equal values get equal pseudonyms everywhere; with the key the permutation can be undone. Cards keep a
valid check digit, dates stay calendar dates, separators stay in place. Null text stays null; text without
findings is returned unchanged; repeated rows give equal results.
"""
import datetime
import hashlib
import re
from collections.abc import Iterator
from math import prod

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean

KEY = b"hopcore-pseudonym-key"  # for trials only: give a secret one to pseudonymise()
ROUNDS = 8
ACCENTED = "àáâãäåæçèéêëìíîïñòóôõöøùúûüýÿßœ"
LOWER = "abcdefghijklmnopqrstuvwxyz"
MAIL = re.compile(r"[\w.%+\-]+@(?:[\w\-]+\.)+[^\W\d_]{2,}")
IPV4 = re.compile(r"(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?![\d]|\.\d)")
RUN = re.compile(r"\d+(?:[ \-]\d+)*")  # digit groups with single gaps; cards are looked for at the borders of groups
GROUP = re.compile(r"\d+")
PHONE = re.compile(r"(?<![\w])(?:\+?1[ .\-]?)?\(?\d{3}\)?[ .\-]\d{3}[ .\-]\d{4}(?!\d)")
SSN = re.compile(r"(?<!\d)(?!000|666|9)\d{3}-(?!00)\d{2}-(?!0000)\d{4}(?!\d)")
ISO_DATE = re.compile(r"(?<!\d)(?:19|20)\d\d-\d\d-\d\d(?!\d)")
DMY_DATE = re.compile(r"(?<!\d)\d\d([/.])\d\d\1(?:19|20)\d\d(?!\d)")


def permute(digits: list[int], radices: list[int], kind: str, key: bytes = KEY, back: bool = False) -> list[int]:
    """Keyed bijection on mixed-radix numbers: a Feistel network on two halves with modular addition."""
    if not digits:
        return []
    if len(digits) == 1:
        digits, radices = [0, *digits], [1, *radices]
    cut = len(radices) // 2
    ra, rb = radices[:cut], radices[cut:]

    def pack(ds, rs):
        x = 0
        for d, r in zip(ds, rs):
            x = x * r + d
        return x

    def unpack(x, rs):
        out = []
        for r in reversed(rs):
            x, d = divmod(x, r)
            out.append(d)
        return out[::-1]

    a, b, na, nb = pack(digits[:cut], ra), pack(digits[cut:], rb), prod(ra), prod(rb)
    tag = f"{kind}:{radices}".encode()

    def mask(i, x, n):
        h = hashlib.blake2b(b"%d:%d:" % (i, x) + tag, key=key, digest_size=8 + n.bit_length() // 8).digest()
        return int.from_bytes(h, "big") % n

    for i in reversed(range(ROUNDS)) if back else range(ROUNDS):
        s = -1 if back else 1
        if i % 2:
            a = (a + s * mask(i, b, na)) % na
        else:
            b = (b + s * mask(i, a, nb)) % nb
    out = unpack(a, ra) + unpack(b, rb)
    return out[1:] if ra == [1] else out


def luhn(d: list[int]) -> int:
    """Sum modulo 10; 0 for a valid number."""
    return sum(x if k % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for k, x in enumerate(reversed(d))) % 10


def _refill(s: str, digits: list[int]) -> str:
    it = iter(digits)
    return "".join(str(next(it)) if c.isdigit() else c for c in s)


def swap_digits(s: str, kind: str, skip: int = 0, back: bool = False, key: bytes = KEY) -> str:
    d = [int(c) for c in s if c.isdigit()]
    return _refill(s, d[:skip] + permute(d[skip:], [10] * (len(d) - skip), kind, key, back))


def swap_ssn(s: str, back: bool = False, key: bytes = KEY) -> str:
    """Cycle walking stays among the numbers the rule itself finds, so they can be found again and undone."""
    while True:
        s = swap_digits(s, "ssn", 0, back, key)
        if SSN.fullmatch(s):
            return s


def swap_card(s: str, back: bool = False, key: bytes = KEY) -> str:
    d = [int(c) for c in s if c.isdigit()]
    if luhn(d):
        return s
    body = permute(d[:-1], [10] * (len(d) - 1), "card", key, back)
    return _refill(s, [*body, (10 - luhn([*body, 0])) % 10])


def swap_ip(s: str, back: bool = False, key: bytes = KEY) -> str:
    return ".".join(map(str, permute([int(x) for x in s.split(".")], [256] * 4, "ip", key, back)))


def swap_mail(s: str, back: bool = False, key: bytes = KEY) -> str:
    name, host = s.rsplit("@", 1)
    sets = [next((x for x in ("0123456789", LOWER, LOWER.upper(), ACCENTED, ACCENTED.upper()) if len(x) != 1 and c in x), "") for c in name]
    sets = [x if len(x) in (10, 26, len(ACCENTED)) else "" for x in sets]
    at = [i for i, x in enumerate(sets) if x]
    new = permute([sets[i].index(name[i]) for i in at], [len(sets[i]) for i in at], "mail", key, back)
    out = list(name)
    for i, x in zip(at, new):
        out[i] = sets[i][x]
    return "".join(out) + "@" + host


FIRST, DAYS = datetime.date(1900, 1, 1).toordinal(), datetime.date(2099, 12, 31).toordinal() - datetime.date(1900, 1, 1).toordinal() + 1


def swap_date(s: str, form: str, back: bool = False, key: bytes = KEY, late: bool = False) -> str:
    """late: only days after the twelfth, which cannot be read as a month."""
    try:
        x = datetime.datetime.strptime(s, form).toordinal() - FIRST
    except ValueError:
        return s
    while True:  # cycle walking stays in the range of days
        x = int("".join(map(str, permute([int(c) for c in f"{x:05d}"], [10] * 5, "late date" if late else "date", key, back))))
        if x < DAYS:
            d = datetime.date.fromordinal(FIRST + x)
            if not late or d.day > 12:
                return form.replace("%Y", f"{d.year:04d}").replace("%m", f"{d.month:02d}").replace("%d", f"{d.day:02d}")


def swap_slashed(s: str, back: bool = False, key: bytes = KEY) -> str:
    """Day before month; where that is no date, month before day."""
    x = s[2]
    if int(s[3:5]) > 12 and int(s[:2]) <= 12:
        return swap_date(s, f"%m{x}%d{x}%Y", back, key, True)
    return swap_date(s, f"%d{x}%m{x}%Y", back, key)


RULES = [
    (MAIL, lambda s, key: swap_mail(s, key=key)), (IPV4, lambda s, key: swap_ip(s, key=key)),
    (ISO_DATE, lambda s, key: swap_date(s, "%Y-%m-%d", key=key)), (DMY_DATE, lambda s, key: swap_slashed(s, key=key)),
    (SSN, lambda s, key: swap_ssn(s, key=key)), (PHONE, lambda s, key: swap_digits(s, "phone", 1 if sum(c.isdigit() for c in s) == 11 else 0, key=key)),
]


def cards(text: str, taken: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans of 13 to 19 digits with a valid check digit from group border to group border, the longest of a run first."""
    out = []
    for m in RUN.finditer(text):
        if m.end() - m.start() < 13:
            continue
        groups, found = [(m.start() + g.start(), m.start() + g.end()) for g in GROUP.finditer(m.group())], []
        for i, (s, _) in enumerate(groups):
            n = 0
            for a, e in groups[i:]:
                n += e - a
                if n > 19:
                    break
                if n >= 13 and luhn([int(c) for c in text[s:e] if c.isdigit()]) == 0 and not any(s < y and x < e for x, y in taken):
                    found.append((-n, s, e))
        for _, s, e in sorted(found):
            if not any(s < y and x < e for x, y in out):
                out.append((s, e))
    return out


def scrub(text: str | None, key: bytes = KEY) -> tuple[str | None, int]:
    """Text and number of values replaced; spans found by an earlier rule are left alone by later ones."""
    if text is None or not any(c in text for c in "0123456789@"):
        return text, 0
    spans: list[tuple[int, int, str]] = []
    for rx, f in RULES:
        for m in rx.finditer(text):
            new = f(m.group(), key)
            if new != m.group() and not any(m.start() < e and s < m.end() for s, e, _ in spans):
                spans.append((m.start(), m.end(), new))
    spans += [(s, e, swap_card(text[s:e], key=key)) for s, e in cards(text, [x[:2] for x in spans])]
    at, out = 0, []
    for s, e, new in sorted(spans):
        out += [text[at:s], new]
        at = e
    return "".join([*out, text[at:]]), len(spans)


def pseudonymise(docs: DataFrame, key: bytes = KEY) -> DataFrame:
    """docs with text replaced; any other columns are kept."""
    @F.pandas_udf("text string, n_pii long")
    @lean
    def f(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for s in parts:
            yield pd.DataFrame([scrub(x, key) for x in s], columns=["text", "n_pii"])

    return docs.withColumn("__hopcore_p", f("text"))


def stage_pii(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = pseudonymise(docs).withColumn("text", F.col("__hopcore_p.text")).drop("__hopcore_p")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(docs.columns)


def op3_pii_pseudonyms(spark, sf_dir):
    from .common import documents
    return pseudonymise(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", F.col("__hopcore_p.text").alias("text"), F.col("__hopcore_p.n_pii").alias("n_pii"))
