"""Personal data by a semi-Markov conditional random field over candidate spans, beside exact base patterns."""

from __future__ import annotations

import hashlib
import math
import random
import re
from bisect import bisect_right
from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .common import free_prefix, map_columns

#: The kinds, in the order in which spans are listed. Those after the phone come from the model alone.
KINDS = ("email", "ip", "card", "phone", "secret", "account", "person", "address")
BASE_KINDS = KINDS[:4]
#: Longest segment of the model in code points: the entities are bounded. What is longer is offered in pieces, none is left out.
MAX_SEGMENT = 256

_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
_CARD = re.compile(r"(?<![0-9])[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_TOKEN = re.compile(r"[A-Za-z0-9_+/=-]{16,}+")
_ACCOUNT = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])|(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])")
_DIGIT = re.compile(r"[0-9]")
#: Public forms of access keys; words before a password; forms of names and of postal addresses.
_ACCESS = re.compile(r"(?<![A-Za-z0-9])(?:(?:AKIA|ASIA)[A-Z0-9]{16}|gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|AIza[A-Za-z0-9_-]{35}|sk_(?:live|test)_[A-Za-z0-9]{16,})(?![A-Za-z0-9])")
_SIGNED = re.compile(r"(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{5,}+\.[A-Za-z0-9_-]{5,}+(?:\.[A-Za-z0-9_-]*+)?")
_KEY_BLOCK = re.compile(r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----")
_KEY_END = re.compile(r"-----END [A-Z ]{0,40}PRIVATE KEY-----")
_PASSWORD = re.compile(r"(?:pass(?:word|wd|phrase|code)|pwd)[\"']?(?: is)?\s{0,3}[:=]\s{0,3}[\"']?([^\s\"']{4,64})", re.I)
_PERSON = re.compile(r"\b(?:Mr|Mrs|Ms|Dr|Prof|Herr|Frau|Mme|Monsieur|Madame|Señora?|[Nn]ame(?: is)?:?|Signed by|Dear)\.? (?!(?:Sir|Madam|All|Customer|Editor|Friends?|Team)\b)((?:[^\W\d_a-zà-ÿ][\w'’-]{0,30})(?: [^\W\d_a-zà-ÿ][\w'’-]{0,30}){0,3})")
_ADDRESS = re.compile(
    r"\b\d{1,5}[a-z]? (?:[A-Z][\w'-]{0,30} ){1,3}(?:Street|St|Avenue|Ave|Road|Rd|Lane|Ln|Drive|Boulevard|Blvd|Way|Court|Square|Place|Terrace)\b"
    r"|\b[A-ZÄÖÜ][\wäöüß-]{0,30}(?:straße|strasse|weg|platz|allee|gasse) \d{1,4}[a-z]?\b|\b\d{1,4},? (?:rue|avenue|boulevard|place|chemin) (?:(?:de|du|des|la|le) ){0,3}[A-ZÀ-Þ][\w'-]{0,30}"
    r"|\b[Cc]alle (?:(?:de|del|la|las|los) ){0,3}[A-ZÀ-Þ][\w'-]{0,30},? \d{1,4}\b"
)
_CITY = re.compile(r",? (?:[A-Z]{2} )?\d{4,5}(?:-\d{4})?(?: [A-ZÀ-Þ][\w-]{0,30})?|, [A-ZÀ-Þ][\w-]{0,30},? (?:[A-Z]{2} )?\d{4,5}")
_GROUP = re.compile(r"[0-9]+")
_BESIDE = re.compile(r"[0-9][ ().-]{1,3}$"), re.compile(r"[ ().-]{1,3}[0-9]")

Span = tuple[str, int, int]


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def _emails(text: str) -> list[Span]:
    """Leftmost matches without overlap, in linear time: from each @ back over the local part, on over the domain."""
    out, done = [], 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append(("email", start, m.end()))
        done = m.end() if m else at + 1
        at = text.find("@", done)
    return out


def base_spans(text: str) -> list[Span]:
    """The exact patterns by kind and start; a match that fails its test is dropped and not tried again from within."""
    out = _emails(text)
    if not _DIGIT.search(text):
        return out
    out += [("ip", m.start(), m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 16 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(text) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]
    return out


def pieces(start: int, end: int) -> list[tuple[int, int]]:
    """A token as one segment, or cut evenly into the fewest that the bound allows."""
    n = -(-(end - start) // MAX_SEGMENT)
    cuts = [start + (end - start) * k // n for k in range(n + 1)]
    return list(zip(cuts, cuts[1:]))


def numbers(text: str) -> list[Span]:
    """Segments of whole groups of digits: 16 to 19 digits as a card, 9 to 15 as a phone, which may have brackets and dots.

    From each group at most 19 digits on are tried, so a long run of numbers gives candidates in proportion to its length.
    """
    groups, out = [m.span() for m in _GROUP.finditer(text)], []
    for i, (start, _) in enumerate(groups):
        digits, plain = 0, True
        for j in range(i, len(groups)):
            first, end = groups[j]
            if j > i:
                gap = text[groups[j - 1][1] : min(first, groups[j - 1][1] + 4)]
                if len(gap) > 3 or gap.strip(" ().-"):
                    break
                plain = plain and gap in (" ", "-")
            digits += end - first
            if digits > 19:
                break
            if plain and digits >= 16:
                out.append(("card", start, end))
            if 9 <= digits <= 15:
                opened = text[start - 1 : start] == "(" and ")" in text[start:end]
                out.append(("phone", start - opened, end))
    return out


def shapes(text: str) -> dict[Span, str]:
    """Segments of known forms (access keys, signed tokens, key blocks, passwords, names, addresses) with the form's name.

    A name gives each run of its first words, an address itself with and without the place behind it; longer ones come in pieces.
    """
    out: dict[Span, str] = {}

    def add(kind: str, start: int, end: int, shape: str) -> None:
        for cut in pieces(start, end):
            out.setdefault((kind, *cut), shape)

    if _DIGIT.search(text):
        for m in _ACCESS.finditer(text):
            add("secret", *m.span(), "access")
        for m in _ADDRESS.finditer(text):
            add("address", *m.span(), "street")
            if place := _CITY.match(text, m.end()):
                add("address", m.start(), place.end(), "place")
    if "eyJ" in text:
        for m in _SIGNED.finditer(text):
            add("secret", *m.span(), "signed")
    if "-----BEGIN" in text:
        for m in _KEY_BLOCK.finditer(text):
            end, following = _KEY_END.search(text, m.end()), _KEY_BLOCK.search(text, m.end())
            whole = end and not (following and following.start() < end.start())
            add("secret", m.start(), end.end() if whole else m.end(), "block")
    for m in _PASSWORD.finditer(text):
        value = m[1].rstrip(".,;:!?)>]")
        if len(value) >= 4:
            add("secret", m.start(1), m.start(1) + len(value), "password")
    for m in _PERSON.finditer(text):
        for end in [m.start(1) + k for k, c in enumerate(m[1]) if c == " "] + [m.end(1)]:
            add("person", m.start(1), end, "named")
    return out


def candidates(text: str, base: list[Span], shaped: dict[Span, str] | None = None) -> list[Span]:
    """Segments that the model may choose: the base spans, known forms, and long tokens and numbers under every kind they could be.

    A run of numbers gives each of its segments that a number could be, a token with an assignment in it also its value alone,
    so that the model finds where one ends and the next begins; a token beyond the bound comes in pieces.
    """
    out = [s for s in base if s[2] - s[1] <= MAX_SEGMENT]
    shaped = shapes(text) if shaped is None else shaped
    found = list(shaped)
    for m in _TOKEN.finditer(text):
        value = m.start() + m[0].rstrip("=").rfind("=") + 1
        for start in {m.start(), value}:
            found += [("secret", *cut) for cut in pieces(start, m.end()) if _DIGIT.search(text, *cut)]
    found += [("account", m.start(), m.end()) for m in _ACCOUNT.finditer(text)]
    if _DIGIT.search(text):
        for m in _CARD.finditer(text):
            n = sum(c.isdigit() for c in m[0])
            if 9 <= n <= 19:
                found += [(kind, m.start(), m.end()) for kind in ("phone", "card")]
        found += numbers(text)
    return list(dict.fromkeys(out + found))


#: Words before a span that speak for a kind.
CUES = {
    "secret": frozenset("token key secret password passwd pwd apikey api auth bearer credential session".split()),
    "phone": frozenset("phone tel telephone call mobile fax cell whatsapp".split()),
    "card": frozenset("card visa mastercard amex credit debit".split()),
    "account": frozenset("iban account ssn social bic konto".split()),
    "email": frozenset("mail email contact".split()), "ip": frozenset("ip host server address".split()),
    "person": frozenset("name mr mrs ms dr prof signed dear herr frau".split()), "address": frozenset("address street lives at ship deliver".split()),
}
#: Words before a hexadecimal number that make it a digest of something, not a secret.
DIGESTS = frozenset("commit sha md hash checksum digest revision rev blob tree etag fingerprint".split())
_CUE = re.compile(r"[a-z]+")


def features(text: str, span: Span, shape: str = "") -> list[str]:
    """What the model sees of a whole segment; ``shape`` names its known form."""
    kind, start, end = span
    own = text[start:end]
    n = len(own)
    digits = sum(c.isdigit() for c in own)
    before = text[max(0, start - 32) : start]
    found = [f"kind={kind}", f"{kind}:length={min(n // 8, 6)}", f"{kind}:digits={8 * digits // n}"]
    cues = _CUE.findall(before.lower())
    if not CUES[kind].isdisjoint(cues):
        found.append(f"{kind}:cue")
    if shape:
        found.append(f"{kind}:shape={shape}")
        if shape in ("access", "signed", "block"):  # such a form says all; length and letters of a piece tell nothing
            return found
    if before[-1:].isalnum() or text[end : end + 1].isalnum():
        found.append(f"{kind}:glued")
    if kind in ("card", "phone") and (_BESIDE[0].search(before) or _BESIDE[1].match(text, end)):
        found.append(f"{kind}:beside")
    if kind == "secret":
        if before[-1:] in "\"'" and before and text[end : end + 1] == before[-1:]:
            found.append("secret:quoted")
        if re.search(r"[=:]\s*[\"']?$", before):
            found.append("secret:assigned")
        if re.fullmatch(r"[0-9a-f]+|[0-9A-F]+", own):
            found.append("secret:hex")
            if not DIGESTS.isdisjoint(cues[-2:]):
                found.append("secret:digest")
        if "=" in own.rstrip("="):
            found.append("secret:names")
        mix = sum(bool(re.search(p, own)) for p in ("[a-z]", "[A-Z]", "[0-9]"))
        found.append(f"secret:mix={mix}")
        turns = sum(a.isdigit() != b.isdigit() for a, b in zip(own, own[1:]))
        found.append(f"secret:turns={min(5, 12 * turns // n)}")
    elif kind == "card":
        found.append(f"card:luhn={16 <= digits <= 19 and luhn(''.join(c for c in own if c.isdigit()))}")
    elif kind == "phone":
        found.append(f"phone:plus={own[0] == '+'}")
        found.append(f"phone:grouped={bool(re.search('[ ().-]', own))}")
    elif kind == "person":
        found.append(f"person:words={own.count(' ') + 1}")
        found.append(f"person:goes_on={text[end : end + 1] == ' ' and text[end + 1 : end + 2].isupper()}")
    elif kind == "address":
        found.append(f"address:goes_on={bool(_CITY.match(text, end))}")
    elif kind == "account":
        found.append(f"account:iban={own[0].isalpha() and _iban(own)}")
    return found


def _iban(text: str) -> bool:
    s = text.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _lattice(spans: list[Span]) -> tuple[list[int], list[int]]:
    """Order of the spans by end, and for each place in it how many spans end at or before its start."""
    order = sorted(range(len(spans)), key=lambda k: (spans[k][2], spans[k][1], KINDS.index(spans[k][0])))
    ends = [spans[k][2] for k in order]
    return order, [bisect_right(ends, spans[k][1]) for k in order]


def decode(spans: list[Span], scores: list[float]) -> list[int]:
    """The segments of the best joint segmentation: the largest sum of scores without overlap, the text between scoring 0."""
    order, before = _lattice(spans)
    best = [0.0]
    for place, k in enumerate(order):
        best.append(max(best[-1], best[before[place]] + scores[k]))
    chosen, at = [], len(order)
    while at:
        k = order[at - 1]
        if best[at] > best[at - 1] and best[at] == best[before[at - 1]] + scores[k]:
            chosen.append(k)
            at = before[at - 1]
        else:
            at -= 1
    return chosen[::-1]


def marginals(spans: list[Span], scores: list[float]) -> list[float]:
    """Probability of each segment over all segmentations, by forward and backward sums."""
    order, before = _lattice(spans)
    n = len(order)
    add = lambda a, b: max(a, b) + math.log1p(math.exp(-abs(a - b)))
    forward = [0.0]
    for place, k in enumerate(order):
        forward.append(add(forward[-1], forward[before[place]] + scores[k]))
    # backward[i]: log sum over segmentations of what follows the first i places
    gain = [-math.inf] * (n + 1)
    out = [0.0] * n
    backward = [-math.inf] * (n + 1)
    backward[n] = 0.0
    for at in range(n, 0, -1):
        k, b = order[at - 1], before[at - 1]
        out[k] = math.exp(min(0.0, forward[b] + scores[k] + backward[at] - forward[n]))
        backward[at - 1] = backward[at] if backward[at - 1] == -math.inf else add(backward[at - 1], backward[at])
        take = scores[k] + backward[at]
        backward[b] = take if backward[b] == -math.inf else add(backward[b], take)
    del gain
    return out


def fit(examples: list[tuple[str, list[Span]]], rounds: int = 25, rate: float = 0.3, penalty: float = 0.002) -> dict[str, float]:
    """Weights of the conditional likelihood by stochastic gradient steps; examples are texts with their true spans."""
    weights: dict[str, float] = {}
    data = []
    for text, gold in examples:
        shaped, own = shapes(text), set(gold)
        spans = candidates(text, base_spans(text), shaped)
        data.append((spans, [features(text, s, shaped.get(s, "")) for s in spans], [s in own for s in spans]))
    for r in range(rounds):
        step = rate / (1 + 0.2 * r)
        for spans, seen, gold in data:
            scores = [sum(weights.get(f, 0.0) for f in fs) for fs in seen]
            for fs, p, g in zip(seen, marginals(spans, scores), gold):
                for f in fs:
                    weights[f] = weights.get(f, 0.0) * (1 - step * penalty) + step * (g - p)
    return {f: round(w, 3) for f, w in weights.items()}


def labelled_texts(n: int = 800, seed: int = 3) -> list[tuple[str, list[Span]]]:
    """Generated sentences with personal data and look-alikes (order numbers, long words, dates, versions)."""
    rng = random.Random(seed)
    words = [a + b for a in ("lo", "mer", "ta", "qui", "ven", "sor") for b in ("na", "rit", "do", "lem", "ka")]
    digits = lambda k: "".join(rng.choice("0123456789") for _ in range(k))

    def card() -> str:
        head = digits(15)
        return next(head + c for c in "0123456789" if luhn(head + c))

    def iban() -> str:
        own = digits(18)
        return next(f"DE{k:02d}{own}" for k in range(100) if _iban(f"DE{k:02d}{own}"))

    def coded() -> str:
        own = card()
        return own + next(c for c in (f" {k:03d}" for k in range(rng.randint(0, 900), 1000)) if not luhn(own + c[1:]))

    mixed = lambda k: "".join(rng.choice("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789") for _ in range(k))
    hexed = lambda k: "".join(rng.choice("0123456789abcdef") for _ in range(k))
    makers = [
        ("email", lambda: f"{rng.choice(words)}.{digits(2)}@{rng.choice(words)}.example.com", ("", "mail ")), ("ip", lambda: ".".join(str(rng.randint(0, 255)) for _ in range(4)), ("", "host ")),
        ("card", card, ("", "card ")), ("phone", lambda: f"+{digits(1)} ({digits(3)}) {digits(3)}-{digits(4)}", ("", "call ")),
        ("phone", lambda: f"{digits(3)}-{digits(3)}-{digits(4)}", ("phone ", "call ", "tel ")), ("secret", lambda: hexed(rng.choice((32, 40, 64))), ('token = "', "key: ", "secret=")),
        ("secret", lambda: mixed(rng.choice((24, 36, 40))), ("secret=", 'api key "', "password: ", "access_key=", "API_TOKEN=")), (None, lambda: hexed(rng.choice((32, 40, 64))), ("commit ", "sha256:", "md5 ", "checksum ", "", "")),
        ("secret", lambda: f"AKIA{digits(4)}{mixed(12).upper()}", ("", "aws_key=", "key ")), ("secret", lambda: f"ghp_{mixed(36)}", ("", "token ")), ("secret", lambda: f"eyJ{mixed(20)}.{mixed(40)}.{mixed(30)}", ("", "Bearer ", "jwt=")),
        ("secret", lambda: f"-----BEGIN RSA PRIVATE KEY-----\n{mixed(64)}\n{mixed(64)}\n-----END RSA PRIVATE KEY-----", ("", "key:\n")), ("secret", lambda: f"{mixed(rng.randint(4, 8))}{rng.choice('!?#x')}{mixed(3)}", ("password: ", "pwd=", 'passwd = "')),
        (None, lambda: rng.choice(("none", "your password here", "required", "***")), ("password: ", "Password = ")),
        ("person", lambda: " ".join(rng.choice(words).title() for _ in range(rng.choice((1, 2, 2, 3)))), ("Dr. ", "my name is ", "Mrs ", "Name: ", "Dear ")),
        ("address", lambda: f"{digits(2).lstrip('0') or 7} {rng.choice(words).title()} {rng.choice(('Street', 'Road', 'Avenue'))}{rng.choice(('', ', ' + digits(5) + ' ' + rng.choice(words).title()))}", ("", "lives at ")),
        ("address", lambda: f"{rng.choice(words).title()}straße {digits(2).lstrip('0') or 7}{rng.choice(('', ', ' + digits(5) + ' ' + rng.choice(words).title()))}", ("", "at ")), ("account", iban, ("iban ", "")), ("account", lambda: f"{digits(3)}-{digits(2)}-{digits(4)}", ("ssn ",)),
        ("card", lambda: f"{card()} {card()}", ("", "card ")), ("card", coded, ("", "card ")), ("phone", lambda: f"({digits(3)}) {digits(3)}-{digits(4)}", ("phone ", "call ", "")),
        ("phone", lambda: ".".join((digits(3), digits(3), digits(4))), ("phone ", "call ", "tel ")), ("secret", lambda: mixed(rng.choice((300, 600))), ('token = "', "key: ")),
        (None, lambda: digits(rng.choice((9, 12, 16))), ("order ", "number ", "")), (None, lambda: "-".join(rng.choice(words) for _ in range(4)) + digits(1), ("", "key ")),
        (None, lambda: f"/{rng.choice(words)}/{rng.choice(words)}/{rng.choice(words)}{digits(2)}", ("", "see ")), (None, lambda: "".join(rng.choice(words) for _ in range(5)) + "2024", ("",)),
        (None, lambda: f"{digits(3)}-{digits(3)}-{digits(4)}", ("part ", "")), (None, lambda: f"{digits(4)}-{digits(2)}-{digits(2)} {digits(4)}", ("", "on ")),
    ]
    out = []
    for _ in range(n):
        text, gold = "", []
        for _ in range(rng.randint(1, 4)):
            text += " ".join(rng.choice(words) for _ in range(rng.randint(2, 9))) + " "
            kind, make, cues = rng.choice(makers)
            text += (cue := rng.choice(cues))
            start, own = len(text), make()
            text += own
            if kind == "card":
                gold += [(kind, start + k, start + k + 16) for k in range(0, len(own) - 15, 17)]
            elif kind:
                gold += [(kind, *cut) for cut in pieces(start, len(text))]
            text += ('"' if cue.endswith('"') else "") + rng.choice((" ", ". ", ", "))
        spans = base_spans(text)
        gold += [s for s in spans if s not in gold]
        out.append((text, gold))
    return out


@lru_cache(maxsize=1)
def default_weights() -> dict[str, float]:
    return fit(labelled_texts())


def find_spans(text: str, weights: dict[str, float]) -> tuple[list[Span], list[Span]]:
    """Base spans, and all spans: base ones stay, and those the model chooses join where they overlap none of them."""
    base = base_spans(text)
    shaped = shapes(text)
    spans = candidates(text, base, shaped)
    scores = [sum(weights.get(f, 0.0) for f in features(text, s, shaped.get(s, ""))) for s in spans]
    taken = sorted((s, e) for _, s, e in base)
    starts, reach = [s for s, _ in taken], []
    for _, e in taken:
        reach.append(max(e, reach[-1] if reach else 0))
    found = list(base)
    for k in decode(spans, scores):
        kind, start, end = spans[k]
        place = bisect_right(starts, end - 1)
        if place == 0 or reach[place - 1] <= start:
            found.append(spans[k])
    order = lambda s: (KINDS.index(s[0]), s[1])
    return sorted(base, key=order), sorted(found, key=order)


def _listed(spans: list[Span]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


RESULT = StructType([
    StructField("doc_id", LongType()), *[StructField(f"n_{k}", LongType()) for k in BASE_KINDS],
    StructField("base_sha256", StringType()), StructField("spans", StringType()),
])


def personal_data(docs: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """One row a document: counts and digest of the base spans, and all spans as text.

    Positions are code points, ends exclusive. Null and empty texts have no spans (the digest is that of the empty
    string); repeated rows are repeated.
    """
    known = dict(weights or default_weights())

    def setup():
        def row(doc_id, text):
            base, spans = find_spans(text or "", known)
            counts = [sum(k == own for k, _, _ in base) for own in BASE_KINDS]
            return doc_id, *counts, hashlib.sha256(_listed(base).encode()).hexdigest(), _listed(spans)

        return row

    return map_columns(docs, ["doc_id", "text"], RESULT, setup)


def masked(text: str, spans: list[Span]) -> str:
    """``text`` with every span as <KIND>; of spans that overlap the first to start names the whole."""
    out, at = [], 0
    for kind, start, end in sorted(spans, key=lambda s: (s[1], -s[2])):
        if start >= at:
            out += [text[at:start], f"<{kind.upper()}>"]
        at = max(at, end)
    return "".join(out) + text[at:]


def mask_personal_data(docs: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """``docs`` with personal data masked in ``text`` and ``n_chars`` set to the new length where a text changed.

    Null texts stay null; other columns go through.
    """
    known = dict(weights or default_weights())

    @F.pandas_udf(StringType())
    def mask(texts: pd.Series) -> pd.Series:
        return pd.Series([masked(t, find_spans(t, known)[1]) if t else t for t in texts], dtype=object)

    own = free_prefix(docs) + "masked"
    seen = docs.withColumn(own, mask("text"))
    changed = F.col(own) != F.col("text")
    return seen.withColumns({
        "n_chars": F.when(changed, F.char_length(own).cast("long")).otherwise(F.col("n_chars")), "text": F.col(own),
    }).select(*docs.columns)
