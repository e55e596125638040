"""Personal data and secrets: regular expressions propose spans, checksums confirm them, nearby words move their score.

All in expressions: ``split`` and ``regexp_extract_all`` with one pattern give what stands between matches and
the matches, and running lengths give positions. Patterns start at the left edge of a run (or where the last
match ended) and never give back, so a text of any length is scanned in linear time; work on n matches of a text
grows with n to the power of 1.5.

Base kinds are email, ip, card and phone; they stay whatever their score. Added kinds need a score of
``KEEP``: iban (mod 97), id_number and local_phone, which need a word that speaks of them nearby, and secrets:
key_block, access_key, token (by their issuers' prefixes) and credential (a name such as password, a sign and a value
with letters and digits). Context words are whole words among the last ``NEAR`` code points before a span, as far back
as the match before the last one of its kind.

An iban's pattern proposes starts. Words and numbers may follow it in the same run of upper-case letters and
digits, so mod 97 is tried at every word end of the run and the longest code that passes is taken; a start
whose run has none takes nothing from the starts after it.

Defined results: a null text is empty and has no spans; repeated rows are treated alike, each; an empty table
gives an empty table; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from growcp.llm.columns import blocks, let, piece, scanned

KEEP = 0.6
#: Code points before a span in which its words count.
NEAR = 48
_LOCAL = "A-Za-z0-9._%+-"
_PHONE_WORDS = "phone|telephone|tel|call|mobile|cell|fax|anruf|telefon|handy|appel|appeler|téléphone|teléfono|llamar"
_BLOCK_NAME = "(?:[A-Z0-9]+ ){0,3}PRIVATE KEY(?: BLOCK)?-----"
#: Prefixes that issuers give to tokens, with what follows them (fixed values).
_TOKENS = "gh[pousr]_[A-Za-z0-9]{36}|github_pat_[A-Za-z0-9_]{22,}+|glpat-[A-Za-z0-9_-]{20,}+|xox[abprs]-[A-Za-z0-9-]{10,}+|sk-[A-Za-z0-9_-]{20,}+|[rs]k_live_[A-Za-z0-9]{16,}+|AIza[A-Za-z0-9_-]{35}|npm_[A-Za-z0-9]{36}|hf_[A-Za-z0-9]{30,}+|eyJ[A-Za-z0-9_-]{8,}+\\.[A-Za-z0-9_-]{8,}+\\.[A-Za-z0-9_-]{8,}+"
_SECRET_NAME = "(?i:password|passwd|passwort|pwd|secret|token|api[_-]?key|access[_-]?key|auth[_-]?key|client[_-]?secret|secret[_-]?key|access[_-]?token|auth[_-]?token)"
#: An account code has 15 to 34 characters, a space before each but the first four at most; the window holds one more.
_IBAN_HEAD, _IBAN_LEAST, _IBAN_WINDOW = "(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}", 15, 65


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str
    needs: str  # a text without it has no match
    prior: float
    context: str
    base: bool


KINDS = (
    Kind("email", f"(?:(?<![{_LOCAL}])|\\G)[{_LOCAL}]++@[A-Za-z0-9-]++(?:\\.[A-Za-z0-9-]++)++", "@", 0.9, "mail|email|contact|write|kontakt|correo|courriel", True),
    Kind("ip", "(?<![0-9])[0-9]++\\.[0-9]++\\.[0-9]++\\.[0-9]++", "[0-9]\\.[0-9]", 0.7, "ip|host|server|address|adresse|dirección", True),
    Kind("card", "[0-9](?:[\\x20-]?[0-9])++", "[0-9]", 0.8, "card|visa|credit|debit|karte|carte|tarjeta", True),
    Kind("phone", "\\+[0-9][\\x20().0-9-]+[0-9]", "\\+[0-9]", 0.7, _PHONE_WORDS, True),
    Kind("iban", _IBAN_HEAD + "(?=(?:\\x20?[A-Z0-9]){11})", "[A-Z]{2}[0-9]{2}", 0.8, "iban|account|konto|compte|cuenta", False),
    Kind("id_number", "(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "[0-9]-[0-9]", 0.4, "ssn|social security|tax|insurance", False),
    Kind("local_phone", "(?<![0-9+().-])\\(?[0-9]{3}\\)?[\\x20.-][0-9]{3}[.-][0-9]{4}(?![0-9-])", "[0-9]", 0.4, _PHONE_WORDS, False),
    Kind("key_block", f"-----BEGIN {_BLOCK_NAME}(?:[A-Za-z0-9+/=:,\\s]*+-----END {_BLOCK_NAME})?", "-----BEGIN ", 1.0, "", False),
    Kind("access_key", "(?<![A-Za-z0-9])A(?:KIA|SIA)[0-9A-Z]{16}(?![A-Za-z0-9])", "A[KS]IA", 0.9, "", False),
    Kind("token", f"(?<![A-Za-z0-9_-])(?:{_TOKENS})", "gh[pousr]_|github_pat_|glpat-|xox|sk-|k_live_|AIza|npm_|hf_|eyJ", 0.9, "", False),
    Kind("credential", f"(?<![A-Za-z0-9]){_SECRET_NAME}[\"']?\\s{{0,3}}(?::=|=>|[:=])\\s{{0,3}}[\"']?(?=[^\\s\"']{{0,127}}[0-9])(?=[^\\s\"']{{0,127}}[A-Za-z])[^\\s\"']{{8,128}}+", "[:=]", 0.8, "", False),
)


def _digits(hit: Column) -> Column:
    return F.regexp_replace(hit, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the digits, from the right each second doubled and 9 taken off above 9, sum to a multiple of 10."""

    def add(total: Column, i: Column) -> Column:
        d = F.substr(digits, F.length(digits) - i, F.lit(1)).cast("int")
        twice = F.when(i % 2 == 0, d).when(d > 4, 2 * d - 9).otherwise(2 * d)
        return total + twice

    return F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), add) % 10 == 0


def mod97(code: Column) -> Column:
    """Whether an account code, its first four characters moved to the end and letters read as 10 to 35, is 1 modulo 97."""
    plain = F.regexp_replace(code, "\\x20", "")
    turned = F.concat(F.substr(plain, F.lit(5)), F.substr(plain, F.lit(1), F.lit(4)))

    def read(value: Column, i: Column) -> Column:
        c = F.ascii(F.substr(turned, i, F.lit(1)))
        return F.when(c >= 65, (value * 100 + c - 55) % 97).otherwise((value * 10 + c - 48) % 97)

    return F.aggregate(F.sequence(F.lit(1), F.length(turned)), F.lit(0), read) == 1


def _valid(kind: Kind, hit: Column) -> Column:
    if kind.name == "ip":
        short = lambda q: (F.length(q) <= 2) | ((F.length(q) == 3) & (q <= "255"))
        return F.forall(F.split(hit, "\\."), lambda part: short(F.regexp_replace(part, "^0+", "")))
    if kind.name == "card":
        return let(_digits(hit), lambda d: F.when(F.length(d).between(16, 19), luhn(d)).otherwise(F.lit(False)))
    if kind.name == "phone":
        return F.length(_digits(hit)).between(8, 15)
    return F.lit(True)


def _ibans(text: Column, starts: Column) -> Column:
    """Account codes at ``starts`` (s, e, i), each to the last word end where mod 97 holds, without overlaps."""

    def last(ahead: Column) -> Column:
        run = F.regexp_extract(ahead, "^[A-Z]{2}[0-9]{2}(?:\\x20?[A-Z0-9]){11,30}", 0)

        def holds(n: Column) -> Column:
            code = F.substr(ahead, F.lit(1), n)
            word_end = F.substr(ahead, n, F.lit(2)).rlike("^[A-Z0-9](?![A-Za-z0-9])")
            return word_end & (F.length(F.regexp_replace(code, "\\x20", "")) >= _IBAN_LEAST) & mod97(code)

        return F.array_max(F.filter(F.sequence(F.lit(_IBAN_LEAST), F.length(run)), holds))

    def whole(cut: Column) -> Column:
        return F.transform(starts, lambda x: F.struct(x["s"].alias("s"), (x["s"] + let(piece(cut, x["s"], F.lit(_IBAN_WINDOW)), last)).alias("e"), x["i"].alias("i")))

    def step(taken: Column, x: Column) -> tuple[Column, Column]:
        free = x["s"] >= taken
        return F.when(free, x["e"]).otherwise(taken), F.when(free, F.array(x)).otherwise(F.array().cast(f"array<{_PLACE}>"))

    found = F.filter(let(blocks(text), whole), lambda x: x["e"].isNotNull())
    return F.when(F.size(starts) > 0, scanned(found, F.lit(0), _PLACE, step)).otherwise(F.array().cast(f"array<{_PLACE}>"))


#: Where a match is, and its number.
_PLACE = "struct<s:int,e:int,i:int>"


def _found(kind: Kind, text: Column) -> Column:
    """Spans of one kind: array of (kind, start, end, score); start and end in code points, end exclusive."""
    none = F.array().cast("array<struct<kind:string,start:int,end:int,score:double>>")
    parts = F.struct(F.split(text, kind.pattern, -1).alias("gaps"), F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0)).alias("hits"))

    def spans(p: Column) -> Column:
        gaps, hits = p["gaps"], p["hits"]
        lengths = F.transform(hits, lambda h, i: F.struct((F.length(F.get(gaps, i)) + F.length(h)).alias("step"), F.length(h).alias("own"), i.alias("i")))

        def step(pos: Column, x: Column) -> tuple[Column, Column]:
            end = pos + x["step"]
            return end, F.array(F.struct((end - x["own"]).alias("s"), end.alias("e"), x["i"].alias("i")))

        def scored(x: Column) -> Column:
            i = x["i"]
            before = F.concat(F.lit(" "), F.coalesce(F.get(gaps, i - 1), F.lit("")), F.coalesce(F.get(hits, i - 1), F.lit("")), F.get(gaps, i))
            near = F.lower(F.right(before, F.lit(NEAR + 1)))
            speaks = near.rlike(f"(?<!\\p{{L}})(?<!^)(?:{kind.context})(?!\\p{{L}})") if kind.context else F.lit(False)
            score = F.least(F.lit(1.0), F.lit(kind.prior) + F.when(speaks, F.lit(0.25)).otherwise(F.lit(0.0)))
            return F.struct(F.lit(kind.name).alias("kind"), x["s"].alias("start"), x["e"].alias("end"), score.alias("score"))

        placed = scanned(lengths, F.lit(0), _PLACE, step)
        valid = let(placed, lambda at: _ibans(text, at)) if kind.name == "iban" else F.filter(placed, lambda x: _valid(kind, F.get(hits, x["i"])))
        return F.transform(valid, scored)

    found = let(parts, spans)
    if not kind.base:
        found = F.filter(found, lambda x: x["score"] >= KEEP)
    return F.when(text.rlike(kind.needs), found).otherwise(none)


def find(df: DataFrame, keep: list[Column], text_col: str = "text") -> DataFrame:
    """``keep``, base_spans and spans: arrays of (kind, start, end, score) by kind as listed, then start."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    wide = df.select(*keep, text.alias("pii_text"), *(_found(k, text).alias(f"pii_{k.name}") for k in KINDS))
    names = wide.columns[: len(wide.columns) - len(KINDS) - 1]
    both = [F.concat(*(F.col(f"pii_{k.name}") for k in KINDS if k.base or not base)) for base in (True, False)]
    return wide.select(*names, *(F.size(f"pii_{k.name}").cast("long").alias(f"n_{k.name}") for k in KINDS), both[0].alias("base_spans"), both[1].alias("spans"))


def written(spans: Column) -> Column:
    """``kind:start:end`` of each span, joined by commas."""
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def redacted(text: Column, spans: Column) -> Column:
    """The text with each span, or run of overlapping spans, replaced by the kind of its first one in brackets."""
    order = F.array_sort(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), (-x["end"]).alias("turned"), x["end"].alias("end"), x["kind"].alias("kind"))))
    kept = "struct<gap:int,start:int,kind:string>"

    def step(pos: Column, x: Column) -> tuple[Column, Column]:
        mark = F.array(F.struct(pos.alias("gap"), x["start"].alias("start"), x["kind"].alias("kind")))
        return F.greatest(pos, x["end"]), F.when(x["start"] >= pos, mark).otherwise(F.array().cast(f"array<{kept}>"))

    def pieces(cut: Column) -> Column:
        clear = lambda m: F.concat(piece(cut, m["gap"], m["start"] - m["gap"]), F.lit("["), F.upper(m["kind"]), F.lit("]"))
        rest = F.array_max(F.transform(spans, lambda x: x["end"]))
        return F.concat(F.array_join(F.transform(scanned(order, F.lit(0), kept, step), clear), ""), piece(cut, rest, F.length(text) - rest))

    return F.when(F.size(spans) == 0, text).otherwise(let(blocks(text), pieces))
