"""Personal data by weak supervision.

One pass over the texts finds base spans (fixed patterns) and candidates (looser patterns: names without a title, numbers with
other separators or none, spelled-out or split addresses of mail and machines, dates, streets), and lets seven labelers vote on
each, knowing nothing of which are base: two by pattern (validity; digits that repeat or count up, and how they are grouped), two
by gazetteer (given names, ends of host names, kinds of streets; words that are capitalised but no names), two by context
(words that announce personal data; words that announce other things) and one by what touches the span. A labeler that has nothing to say
of a kind abstains. Expectation-maximisation over the counts of all kinds and vote patterns, of base spans and candidates alike, estimates
how far each labeler's votes can be believed and how many spans of each kind are personal data. Its posteriors are the soft labels
from which a logistic span classifier is trained, over features that take a bounded number of values, so that
the counts of the whole corpus fit a small table. Candidates that the classifier accepts are added to the base
spans, which always stay.

Defined cases: null text counts as the empty text (no spans, the digest of nothing); very long texts
are searched whole, by patterns that need time in proportion to the text; spans that start together are ordered by
kind; of candidates that overlap the first stays, then the more special; repeated rows give repeated results; an empty
table gives an empty result and trains nothing; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
import re
from bisect import bisect_left
from collections.abc import Iterator
from itertools import accumulate

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, text_of

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "ssn", "iban", "ipv6", "name", "address", "date")
ORDER = {k: i for i, k in enumerate(KINDS)}
#: Of candidates that start together the one of the kind named first stays.
SPECIAL = {k: i for i, k in enumerate(("iban", "ipv6", "ip", "ssn", "date", "card", "phone", "email", "address", "name"))}
ACCEPT = 0.9
ROUNDS = 50
BELIEVED, PRIOR = 0.85, 0.2
LABELERS = 7

# The base patterns.
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")

# Wider patterns, of texts with a digit; each with what must occur in a text for it to be worth a search.
_WIDER = (
    ("phone", "", re.compile(r"(?<![0-9A-Za-z+.-])(?:\([0-9]{2,4}\)[\x20-]?|[0-9]{2,4}[\x20.-])[0-9]{3,4}[\x20.-][0-9]{3,4}(?![0-9A-Za-z-])")),
    ("phone", "", re.compile(r"(?<![0-9A-Za-z+._-])[0-9]{9,12}(?![0-9A-Za-z_-])")),
    ("card", "", re.compile(r"(?<![0-9A-Za-z+._-])[0-9]{13,19}(?![0-9A-Za-z_-])")),
    ("card", "", re.compile(r"(?<![0-9A-Za-z+._-])[0-9]{4}(?:[\x20._/-]{1,2}[0-9]{2,6}){2,4}(?![0-9A-Za-z_-])")),
    ("ssn", "-", re.compile(r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])")),
    ("iban", "", re.compile(r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){3,7}(?:\x20?[A-Z0-9]{1,3})?(?![0-9A-Za-z])")),
    ("ipv6", ":", re.compile(r"(?<![0-9A-Za-z:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Za-z:])")),
    ("ip", "", re.compile(r"(?<![0-9A-Za-z.])[0-9]{1,3}(?:(?:\[\.\]|\(\.\)|\x20?\(?dot\)?\x20?|\x20\.\x20)[0-9]{1,3}){3}(?![0-9A-Za-z])")),
    ("date", "", re.compile(r"(?<![0-9A-Za-z./-])(?:[0-9]{1,2}([./-])[0-9]{1,2}\1(?:19|20)[0-9]{2}|(?:19|20)[0-9]{2}-[0-9]{2}-[0-9]{2})(?![0-9A-Za-z/-])")),
    ("address", "", re.compile(r"(?<![0-9A-Za-z.,])[0-9]{1,5}(?:,?\x20(?:rue|avenue|boulevard|chemin|place)(?:\x20(?:de|du|des|la|le|les)){0,2})?(?:\x20[A-Z][a-zà-ÿ]{1,20}){1,3}")),
    ("address", "", re.compile(r"(?:\b(?:Calle|Avenida|Plaza|Via)(?:\x20(?:de|del|la|los|las)){0,2}(?:\x20[A-Z][a-zà-ÿ]{1,20}){1,3}|\b[A-Z][a-zà-ÿ]{1,20}(?:straße|strasse|weg|platz|gasse|allee))\x20[0-9]{1,4}\b")),
)
_WORDED = re.compile(r"(?<![A-Za-z0-9._-])[A-Za-z0-9._-]{1,64}\x20?(?:\(at\)|\[at\]|\x20at\x20|\x20@\x20)\x20?[A-Za-z0-9-]{1,63}\x20?(?:\(dot\)|\[dot\]|\x20dot\x20|\x20\.\x20)\x20?[A-Za-z]{2,12}(?![A-Za-z0-9])")
_NAMED = re.compile(r"(?<![A-Za-zÀ-ÿ0-9.'-])(?:(?:Mr|Mrs|Ms|Dr|Prof)\.\x20)?[A-ZÀ-Þ][a-zà-ÿ]{1,20}(?:[\x20-](?:[A-Z]\.\x20)?[A-ZÀ-Þ][a-zà-ÿ]{1,20}){1,3}(?![A-Za-zÀ-ÿ])|\b(?:Mr|Mrs|Ms|Dr|Prof)\.\x20[A-ZÀ-Þ][a-zà-ÿ]{1,20}\b")
_TITLE = re.compile(r"(?:Mr|Mrs|Ms|Dr|Prof)\.\x20")

# Gazetteers.
_ENDINGS = frozenset("com org net edu gov io de fr es it eu uk us info biz".split())
_GIVEN = frozenset(
    "Adam Alice Amy Andrea Andrew Angela Anna Anne Antonio Barbara Ben Brian Carlos Carmen Carol Caroline Charles Charlotte Chris Christian Christine Claire Claudia Daniel David Diego Donna Edward Elena Elizabeth Emily Emma Eric Eva Francisco Frank Frédéric George Grace Hannah Hans Heidi Helen Henry Isabel Jack James Jane Javier Jean Jennifer Jens Jessica Joan John Jonas José Joseph Juan Julia Julie Jürgen Karen Karl Kate Kevin Klaus Laura Lena Linda Lisa Louis Lucas Lucía Lukas Luis Manuel Marco Margaret María Maria Marie Mark Markus Martin Mary Matthew Max Maximilian Michael Michel Miguel Monika Nancy Nicolas Nicole Nina Olivia Pablo Patricia Patrick Paul Pedro Peter Petra Philippe Pierre Rachel Rafael Richard Robert Rosa Ruth Sabine Sandra Sarah Sebastian Simon Sofia Sophie Stefan Stephen Steven Susan Susanne Sylvie Thomas Tim Tom Uwe Victoria William Wolfgang".split()
)
_NO_NAMES = frozenset(
    "Monday Tuesday Wednesday Thursday Friday Saturday Sunday January February March April May June July August September October November December New North South East West United States Kingdom City County Lake River Mount Saint University College School Street Road Avenue Park Company Inc Ltd Corporation Bank Press House Church High Street Great Central National International The This That These Those When Where Why How And But For From With Chapter Section Table Figure Part Act Law Court Council Committee Department Ministry Institute Association Society Party World War Summer Winter Spring Autumn Christmas Easter Black White Red Green Blue Day Night Year Press General President Minister Art Museum Open Source Terms Service Privacy Policy Rights Reserved".split()
)
_STREETS = frozenset("street st avenue ave road rd lane ln boulevard blvd drive court square way terrace place rue chemin calle avenida plaza via".split())
_ANNOUNCES = re.compile(r"(?i)\b(?:e-?mail|mail|tel|telephone|phone|call|ring|text|mobile|fax|contact|write|reach|ssn|social security|iban|account|card|visa|paid with|address|lives?|living|moved|deliver|ship|name|named|called|signed|regards|sincerely|ip|host|born|birth|dob|birthday|patient|dear|met|ask|colleague|neighbou?r)\b")
_OTHERWISE = re.compile(r"(?i)\b(?:version|release|isbn|issn|order|invoice|sku|serial|page|pages|section|figure|table|part|build|ticket|item|model|chapter|published|updated|score|id|ref|reference|tracking|lot|batch|room|aged|at|in|of|the)\s*(?:no\.?|number|#)?\s*$")
_BY_ORDER = "0123456789012345678909876543210987654321"


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from each @ so that a long run of letters without one costs nothing."""
    behind, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > behind and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            yield start, m.end()
            behind = m.end()
        at = text.find("@", max(at + 1, behind))


def base_spans(text: str) -> list[tuple[str, int, int]]:
    found = [("email", a, b) for a, b in _emails(text)]
    if _DIGIT.search(text):
        for m in _IP.finditer(text):
            if all(len(q := p.lstrip("0")) <= 3 and int(q or 0) <= 255 for p in m[0].split(".")):
                found.append(("ip", m.start(), m.end()))
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                found.append(("card", m.start(), m.end()))
        if "+" in text:
            for m in _PHONE.finditer(text):
                if 10 <= sum(c.isascii() and c.isdigit() for c in m[0]) <= 15:
                    found.append(("phone", m.start(), m.end()))
    return in_order(found)


def in_order(spans: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    return sorted(spans, key=lambda s: (s[1], ORDER[s[0]], s[2]))


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def _names(text: str) -> Iterator[tuple[str, int, int]]:
    """Runs of capitalised words; where one of them is a given name with a word behind it, from there on."""
    for m in _NAMED.finditer(text):
        start, title = m.start(), _TITLE.match(m[0])
        if not title:
            words = [(w.start(), w[0]) for w in re.finditer(r"[^\x20-]+", m[0])]
            start += next((at for at, w in words[:-1] if w in _GIVEN), 0)
        yield "name", start, m.end()


def candidates(text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Wider matches that touch neither a base span nor each other."""
    found: list[tuple[str, int, int]] = []
    if _DIGIT.search(text):
        for kind, needs, pattern in _WIDER:
            if needs in text:
                found += [(kind, m.start(), m.end()) for m in pattern.finditer(text)]
    if " @ " in text or "at" in text and "dot" in text and (" dot " in text or "dot]" in text or "dot)" in text):
        found += [("email", m.start(), m.end()) for m in _WORDED.finditer(text)]
    found += _names(text)
    if not found:
        return found
    base = sorted((a, b) for _, a, b in base)
    starts, reaches = [a for a, _ in base], list(accumulate((b for _, b in base), max))
    own, reach = [], -1
    for kind, a, b in sorted(found, key=lambda s: (s[1], SPECIAL[s[0]], -s[2])):
        before = bisect_left(starts, b)  # the base spans that start before this one ends
        if a >= reach and not (before and reaches[before - 1] > a):
            own.append((kind, a, b))
            reach = b
    return own


def _near(c: str) -> str:
    return "e" if not c else "s" if c.isspace() else "p" if not c.isalnum() else "d" if c.isdigit() else "a"


def _valid(kind: str, span: str, digits: str) -> str:
    """+ or - where the kind has a rule that its digits must meet."""
    if kind == "card":
        good = 13 <= len(digits) <= 19 and luhn(digits)
    elif kind == "ssn":
        good = digits[:3] not in ("000", "666") and digits[0] != "9" and digits[3:5] != "00" and digits[5:] != "0000"
    elif kind == "iban":
        compact = span.replace(" ", "")
        good = int("".join(str(int(c, 36)) for c in compact[4:] + compact[:4])) % 97 == 1
    elif kind == "phone":
        good = 9 <= len(digits) <= 15 and (len(digits) != 10 or digits[0] > "1")
    elif kind in ("ip", "ipv6"):
        good = kind == "ipv6" or all(int(p) <= 255 for p in re.findall(r"[0-9]+", span))
    elif kind == "date":
        parts = [int(x) for x in re.findall(r"[0-9]+", span)]
        day, month, year = parts if parts[0] < 1000 else parts[::-1]
        good = min(day, month) <= 12 and 1 <= min(day, month) and max(day, month) <= 31 and 1900 <= year <= 2030
    else:
        return "0"
    return "+" if good else "-"


def _listed(kind: str, span: str) -> str:
    """What the gazetteers say."""
    if kind == "email":
        return "+" if re.split(r"[^A-Za-z]+", span.rstrip())[-1].lower() in _ENDINGS else "-"
    words = re.findall(r"[A-Za-zÀ-ÿ]+", span)
    if kind == "name":
        if _TITLE.match(span) or words[0] in _GIVEN and words[-1] not in _NO_NAMES:
            return "+"
        return "-" if any(w in _NO_NAMES for w in words) else "0"
    if kind == "address":
        return "+" if any(w.lower() in _STREETS for w in words) or re.search(r"(?:straße|strasse|weg|platz|gasse|allee)\b", span) else "-"
    return "0"


def votes_and_features(text: str, kind: str, start: int, end: int) -> tuple[str, str]:
    """Seven votes (+ for, - against, 0 none), and the features, as short strings: both take a bounded number of values."""
    span = text[start:end]
    digits = "".join(c for c in span if "0" <= c <= "9")
    before, after = text[max(0, start - 40) : start], text[end : end + 20]
    left, right = _near(text[start - 1] if start else ""), _near(text[end] if end < len(text) else "")
    numeric = kind in ("card", "phone", "ssn", "iban", "ip")
    valid, listed = _valid(kind, span, digits), _listed(kind, span)
    plain = numeric and (len(set(digits)) < 3 or len(digits) > 6 and digits in _BY_ORDER)
    groups = len(re.findall(r"[0-9]+", span)) if numeric else 0
    told, other = bool(_ANNOUNCES.search(before)), bool(_OTHERWISE.search(before))
    votes = (
        valid,
        "0" if not numeric else "-" if plain else "0",
        "0" if kind not in ("card", "phone") else "+" if kind == "card" and groups == 4 or kind == "phone" and (span[0] in "+(" or groups == 3) else "-" if kind == "phone" and groups == 1 else "0",
        listed,
        "+" if told else "-" if kind in ("date", "address", "name") and listed != "+" or kind == "phone" and groups == 1 else "0",
        "-" if other else "0",
        "-" if left in "da" or right in "da" else "0",
    )
    share = min(4, 4 * len(digits) // max(1, len(span)))
    size = min(5, int(math.log2(max(1, end - start))))
    features = f"{ORDER[kind]}|{size}|{share}|{left}|{right}|{ORDER[kind]}{int(told)}|{ORDER[kind]}{valid}|{ORDER[kind]}{listed}|{int(other)}|{int(plain)}|{min(groups, 5)}"
    return "".join(votes), features


SCANNED = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base string, found array<struct<kind:string,start:int,end:int,base:boolean,votes:string,features:string>>"


def scan(docs: DataFrame) -> DataFrame:
    """Base spans and voted candidates of every row."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        kinds = pa.array([], pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("base", pa.bool_()), ("votes", pa.string()), ("features", pa.string())]))).type
        for batch in batches:
            counts: list[list[int]] = [[] for _ in BASE]
            bases, founds = [], []
            for text in map(lambda t: t.as_py(), batch.column(1)):
                base = base_spans(text)
                for i, k in enumerate(BASE):
                    counts[i].append(sum(s[0] == k for s in base))
                bases.append(joined(base))
                rows = []
                for own, spans in ((True, base), (False, candidates(text, base))):
                    for k, a, b in spans:
                        votes, features = votes_and_features(text, k, a, b)
                        rows.append({"kind": k, "start": a, "end": b, "base": own, "votes": votes, "features": features})
                founds.append(rows)
            columns = [batch.column(0), *(pa.array(c, pa.int64()) for c in counts), pa.array(bases, pa.string()), pa.array(founds, kinds)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", *(f"n_{k}" for k in BASE), "base", "found"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(run, SCANNED)


def estimate(patterns: dict[str, float], rounds: int = ROUNDS) -> dict[str, float]:
    """Posterior that a span is personal data, by vote pattern (the votes, then a colon and the kind), from the counts of the patterns.

    Each labeler that votes is right with a chance of its own, which is above one half, as that is what it was written for, and
    starts at BELIEVED, which counts as much as PRIOR of its votes. Each kind has a share of personal data. Votes are
    independent but for that, and to abstain says nothing."""
    votes = {p: p.split(":")[0] for p in patterns}
    kinds = {p: p.partition(":")[2] for p in patterns}
    cast = [[(p, n) for p, n in patterns.items() if votes[p][i] != "0"] for i in range(max(map(len, votes.values()), default=0))]
    right = [BELIEVED] * len(cast)
    share = dict.fromkeys(kinds.values(), 0.5)
    posterior: dict[str, float] = {}
    for _ in range(rounds):
        for p in patterns:
            odds = math.log(share[kinds[p]] / (1 - share[kinds[p]]))
            for i, v in enumerate(votes[p]):
                if v != "0":
                    odds += (1 if v == "+" else -1) * math.log(right[i] / (1 - right[i]))
            posterior[p] = 1 / (1 + math.exp(-max(-30.0, min(30.0, odds))))
        for i, own in enumerate(cast):
            total = sum(n for _, n in own)
            agreed = sum(n * (posterior[p] if votes[p][i] == "+" else 1 - posterior[p]) for p, n in own)
            weight = 10 + PRIOR * total
            right[i] = min(0.99, max(0.6, (BELIEVED * weight + agreed) / (weight + total)))
        for kind in share:
            own = [(n, posterior[p]) for p, n in patterns.items() if kinds[p] == kind]
            share[kind] = min(0.9, max(0.1, (2 + sum(n * q for n, q in own)) / (4 + sum(n for n, _ in own))))
    return posterior


def fit(rows: list[tuple[str, float, float]], steps: int = 400, rate: float = 0.5) -> dict[str, float]:
    """Logistic regression on (features, weight, weight of the positive part): the score of each features string."""
    import numpy as np

    if not rows:
        return {}
    names = sorted({f"{i}={v}" for f, _, _ in rows for i, v in enumerate(f.split("|"))})
    at = {n: i for i, n in enumerate(names)}
    x = np.zeros((len(rows), len(names) + 1))
    x[:, -1] = 1
    for r, (f, _, _) in enumerate(rows):
        for i, v in enumerate(f.split("|")):
            x[r, at[f"{i}={v}"]] = 1
    n = np.array([r[1] for r in rows])
    y = np.array([r[2] for r in rows]) / n
    n = np.sqrt(n) / np.sqrt(n).sum()  # so that rare kinds are heard
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-x @ w))
        w -= rate * (len(names) * (x.T @ (n * (p - y))) / 11 + 1e-3 * w)
    score = 1 / (1 + np.exp(-x @ w))
    return {f: float(s) for (f, _, _), s in zip(rows, score, strict=True)}


def train(scanned: DataFrame) -> tuple[dict[str, float], dict[str, float]]:
    """Posterior by vote pattern, and score by features. Both tables have a bounded number of rows, however many documents there are:
    10 kinds with 3**7 votes at most, and features of a few values each, of which few go together."""
    spans = scanned.select(F.explode("found").alias("s")).groupBy(F.concat_ws(":", "s.votes", "s.kind").alias("votes"), "s.features").agg(F.count(F.lit(1)).alias("n"))
    spans = stored(spans, "pii-counts")
    patterns = {r["votes"]: float(r["n"]) for r in spans.groupBy("votes").agg(F.sum("n").alias("n")).collect()}
    posterior = estimate(dict(sorted(patterns.items()))) if patterns else {}
    if not posterior:
        return {}, {}
    soft = scanned.sparkSession.createDataFrame(list(posterior.items()), "votes string, p double")
    rows = spans.join(F.broadcast(soft), "votes").groupBy("features").agg(F.sum("n").cast("double").alias("n"), F.sum(F.col("n") * F.col("p")).alias("y")).orderBy("features").collect()
    return posterior, fit([(r["features"], r["n"], r["y"]) for r in rows])


def find_pii(docs: DataFrame, accept: float = ACCEPT) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_added of every row."""
    scanned = stored(scan(docs), "pii-scan")
    _, score = train(scanned)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            base, spans, added = [], [], []
            for b, found in zip(batch.column(5), batch.column(6), strict=True):
                base.append(hashlib.sha256(b.as_py().encode()).hexdigest())
                kept = [s for s in found.as_py() if s["base"] or score.get(s["features"], 0.0) >= accept]
                spans.append(joined(in_order([(s["kind"], s["start"], s["end"]) for s in kept])))
                added.append(sum(not s["base"] for s in kept))
            columns = [*batch.columns[:5], pa.array(base, pa.string()), pa.array(spans, pa.string()), pa.array(added, pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", *(f"n_{k}" for k in BASE), "base_sha256", "spans", "n_added"])

    schema = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"
    return scanned.mapInArrow(run, schema)
