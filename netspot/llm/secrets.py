"""Secret scans: a keyword automaton first, anchored patterns only where it hits, then embedded checksums.

One Aho-Corasick automaton holds the keywords of all rules. A rule's pattern is only tried at the places its
keyword marks (``match`` at a position, never a search), in the order of the text, so each kind's matches are
leftmost and do not overlap. Rules may carry a check: a checksum inside the secret (CRC-32 in base 62, Luhn,
mod 97) or structure. Runs of hexadecimal digits have no keyword; every eighth byte is looked at and the
pattern runs only if four in a row of these are such digits, which no run of 32 can avoid.

A run that a check rejects may only have swallowed the word behind it, so shorter beginnings are tried, longest first, wherever
what follows could not be part of the run.

Nulls and empty texts have no spans. Very long texts are scanned whole; places are code points, ends exclusive. Spans of one start
are listed in the order of the kinds. Repeated rows are scanned each, an empty table gives an empty result, and extra columns of
any name are not looked at.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netspot.llm.common import texts_of
from netspot.shipping import ship

ALPHABET = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"


def crc_base62(body: str, digits: int = 6) -> str:
    n, out = zlib.crc32(body.encode()), ""
    for _ in range(digits):
        n, r = divmod(n, 62)
        out = ALPHABET[r] + out
    return out


def crc_ok(token: str) -> bool:
    """The last six characters are the CRC-32 of what stands between prefix and them, in base 62."""
    body = token.rpartition("_")[2]
    return crc_base62(body[:-6]) == body[-6:]


def luhn_ok(number: str) -> bool:
    digits = [int(c) for c in number if c.isascii() and c.isdigit()]
    return 13 <= len(digits) <= 19 and len(set(digits)) > 1 and not sum(sum(divmod(2 * d, 10)) if i % 2 else d for i, d in enumerate(reversed(digits))) % 10


def mod97_ok(account: str) -> bool:
    s = account.replace(" ", "").upper()
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def jwt_ok(token: str) -> bool:
    try:
        head = token.split(".")[0]
        return "alg" in json.loads(base64.urlsafe_b64decode(head + "=" * (-len(head) % 4)))
    except (binascii.Error, ValueError, TypeError):
        return False


@dataclass(frozen=True)
class Rule:
    kind: str
    keywords: tuple[str, ...]  # in lower case; the pattern is tried where one of them starts
    pattern: re.Pattern
    check: Callable[[re.Match], int | bool] | None = None  # the end of the span that passes, or whether the whole does


def _whole(check: Callable[[str], bool]) -> Callable[[re.Match], int]:
    return lambda m: m.end() if check(m[0]) else 0


def _longest(check: Callable[[str], bool], least: int) -> Callable[[re.Match], int]:
    """End of the longest beginning of group 1 that passes and ends where no letter or digit follows; 0 for none."""

    def end_of(m: re.Match) -> int:
        run = m[1]
        for n in range(len(run), least - 1, -1):
            if run[n - 1].isalnum() and (n == len(run) or not run[n].isalnum()) and check(run[:n]):
                return m.start(1) + n
        return 0

    return end_of


#: The three base kinds, then the method's own, in the order in which spans at one place are listed.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
HEX_LONG = re.compile(r"[0-9a-f]{32,}")
BASE = ("assign", "access", "hex")
RULES = (
    Rule("assign", ("password", "passwd", "secret", "token", "apikey", "api_key"), ASSIGN, lambda m: len(m[2]) >= 8),
    Rule("access", ("akia",), ACCESS, lambda m: len(m[0]) >= 16),
    Rule("forge", ("ghp_", "gho_", "ghu_", "ghs_", "ghr_"), re.compile(r"gh[pousr]_[A-Za-z0-9]{36}(?![A-Za-z0-9])"), _whole(crc_ok)),
    Rule("registry", ("npm_",), re.compile(r"npm_[A-Za-z0-9]{36}(?![A-Za-z0-9])"), _whole(crc_ok)),
    Rule("chat", ("xoxb-", "xoxp-", "xoxa-", "xoxr-", "xoxs-"), re.compile(r"xox[baprs]-[0-9]{8,}-[A-Za-z0-9-]{10,}")),
    Rule("maps", ("aiza",), re.compile(r"AIza[A-Za-z0-9_-]{35}(?![A-Za-z0-9_-])")),
    Rule("payment", ("sk_live_", "rk_live_"), re.compile(r"[sr]k_live_[A-Za-z0-9]{16,}")),
    Rule("webtoken", ("eyj",), re.compile(r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+"), _whole(jwt_ok)),
    Rule("privatekey", ("-----begin",), re.compile(r"-----BEGIN (?:[A-Z]+ )?PRIVATE KEY(?: BLOCK)?-----")),
    Rule("card", ("card",), re.compile(r"card(?: number| no\.?)?[:= ]{1,3}(\d(?:[ -]?\d){12,18})(?!\d)", re.IGNORECASE | re.ASCII), _longest(luhn_ok, 13)),
    Rule("account", ("iban",), re.compile(r"IBAN[:= ]{0,3}([A-Z]{2}\d{2}(?: ?[A-Z0-9]){11,30})(?![A-Za-z0-9])", re.ASCII), _longest(mod97_ok, 15)),
    Rule("url", ("://",), re.compile(r"://[A-Za-z0-9._-]+:[^\s:@/]{3,}@[A-Za-z0-9.-]+")),
)
ORDER = {k: i for i, k in enumerate((*BASE, *(r.kind for r in RULES if r.kind not in BASE)))}
IS_HEX = np.zeros(256, bool)
IS_HEX[list(b"0123456789abcdef")] = True


def _machine() -> ahocorasick.Automaton:
    words: dict[str, list[int]] = {}
    for i, r in enumerate(RULES):
        for k in r.keywords:
            words.setdefault(k, []).append(i)
    out = ahocorasick.Automaton()
    for k, rules in words.items():
        out.add_word(k, (len(k), rules))
    out.make_automaton()
    return out


_MACHINE: list[ahocorasick.Automaton] = []


def scan(text: str) -> list[tuple[int, int, str]]:
    """All spans of a text as (start, end, kind), by start and then kind in the listed order."""
    if not _MACHINE:
        _MACHINE.append(_machine())
    raw = text.encode()
    low = raw.lower()  # bytes: only A-Z change, so places stay
    hits: dict[int, list[int]] = {}
    for end, (length, rules) in _MACHINE[0].iter(low.decode()):
        for r in rules:
            hits.setdefault(r, []).append(end - length + 1)
    found = []
    for r, starts in hits.items():
        rule, free = RULES[r], 0
        for at in sorted(starts):
            if at >= free and (m := rule.pattern.match(text, at)):
                free = m.end()  # also a match that fails its check uses up its place
                passed = True if rule.check is None else rule.check(m)
                if passed:
                    free = m.end() if passed is True else passed
                    found.append((at, free, rule.kind))
    seen = IS_HEX[np.frombuffer(raw, np.uint8)[::8]]
    if len(seen) > 3 and (seen[:-3] & seen[1:-2] & seen[2:-1] & seen[3:]).any():
        found += [(m.start(), m.end(), "hex") for m in HEX_LONG.finditer(text)]
    return sorted(found, key=lambda x: (x[0], ORDER[x[2]], x[1]))


SPAN_SCHEMA = "doc_id long, found array<struct<start:long,end:long,kind:string>>"
DIGEST_SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and the spans found; one row per document, narrow."""
    ship(docs.sparkSession)
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            spans = [[{"start": s, "end": e, "kind": k} for s, e, k in scan(t)] for t in texts_of(b, text_col)]
            yield pa.RecordBatch.from_arrays([b.column(id_col), pa.array(spans, kind)], ["doc_id", "found"])

    return docs.select(id_col, text_col).mapInArrow(run, SPAN_SCHEMA)


def digest_columns(found: DataFrame) -> DataFrame:
    """Counts of the base kinds, the digest of the base spans and all spans as text."""
    base = F.filter("found", lambda x: x["kind"].isin(*BASE))
    line = lambda spans: F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")
    count = lambda kind: F.size(F.filter("found", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(count, BASE), F.sha2(line(base), 256).alias("base_sha256"), line(F.col("found")).alias("spans"))


def redact(text: str, spans: list[tuple[int, int, str]]) -> str:
    """The text with every span replaced by its kind in brackets; overlapping spans become one, named by the first."""
    out, at = [], 0
    for s, e, k in spans:
        if s >= at:
            out += [text[at:s], f"[{k}]"]
        at = max(at, e)
    return "".join([*out, text[at:]])


def sha256_of(spans: str) -> str:
    return hashlib.sha256(spans.encode()).hexdigest()
