"""Personal data: labelers that vote on spans, weighed by expectation-maximisation."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.llm.store import materialize
from structsim.llm.text import slices

#: Base kinds and their patterns; fixed values.  base_spans() finds what these find, in linear time.
BASE = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}
_LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED, _DIGITS, _DIGIT = re.compile(r"[0-9.]+"), re.compile(r"[0-9]+"), re.compile(r"[0-9]")
_AT = re.compile(r"\(at\)|\[at\]|\{at\}| at ", re.IGNORECASE)
_SPELLED = re.compile(r" ?[A-Za-z0-9-]{1,63}(?: ?(?:\(dot\)|\[dot\]|\{dot\}| dot |\.) ?[A-Za-z0-9-]{1,63})+", re.IGNORECASE)
#: Kinds that only the classifier can add; looser patterns.
LOOSE = {
    "email_spelled": None,  # _spelled(), from the word for the at sign to both sides
    "phone_local": re.compile(r"(?<![0-9A-Za-z.-])\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9A-Za-z])"),
    "id_number": re.compile(r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])"),
    "secret": re.compile(r"(?<![0-9A-Za-z_-])(?=[A-Za-z_-]*[0-9])[A-Za-z0-9_-]{24,64}(?![0-9A-Za-z_-])"),
}
KINDS = [*BASE, *LOOSE]

#: Gazetteers: endings of domains, mail hosts, country dialling codes, beginnings of cards and of keys; fixed lists.
ENDINGS = frozenset(
    "com org net edu gov mil int info biz name pro io ai app dev co me tv cc xyz online site store tech cloud blog shop eu uk de fr es it nl be lu ch at dk se no fi is ie pt pl cz sk hu ro bg gr hr si rs ua by ru lt lv ee tr il ae sa in pk bd lk cn hk tw jp kr sg my th vn ph id au nz za ng ke eg ma ca us mx br ar cl pe ve uy bo ec".split()
)
MAIL_HOSTS = frozenset("gmail googlemail yahoo hotmail outlook live icloud aol gmx web proton protonmail mail example posteo orange laposte free t-online wanadoo".split())
DIALLING = ("1", "7", "20", "27", "30", "31", "32", "33", "34", "36", "39", "40", "41", "43", "44", "45", "46", "47", "48", "49", "51", "52", "54", "55", "56", "57", "60", "61", "62", "63", "64", "65", "66", "81", "82", "84", "86", "90", "91", "92", "94", "212", "351", "352", "353", "358", "380", "420", "421", "966", "971", "972")
ISSUERS = {13: ("4",), 14: ("36", "38", "30"), 15: ("34", "37"), 16: ("4", "51", "52", "53", "54", "55", "22", "23", "24", "25", "26", "27", "60", "62", "64", "65", "35"), 19: ("4", "62", "60")}
KEY_HEADS = ("AKIA", "ghp_", "gho_", "sk_", "pk_", "xox", "AIza", "glpat", "eyJ")
#: Words beside a span that speak for its kind, or against all kinds.
_MAIL, _CALL = "mail email e-mail contact write reach send courriel correo kontakt escribir écrire address adresse", "phone call tel telephone mobile cell fax ruf telefon telefono téléfono numéro anrufen llame appelez"
CUES = {
    "email": _MAIL, "email_spelled": _MAIL, "ip": "ip host server address addr login from client node", "card": "card visa mastercard amex credit carte karte tarjeta payment paid billing",
    "phone": _CALL, "phone_local": _CALL, "id_number": "ssn social security id passport tax insurance", "secret": "token key secret password passwd pwd api_key apikey bearer credentials auth",
}
CUES = {k: frozenset(v.split()) for k, v in CUES.items()}
AGAINST = frozenset("version versions section page pages chapter isbn figure fig table release sha commit part serial model order invoice looked arrived stayed build".split())
#: The labelers, in the order of their votes.
LABELERS = ("structure", "gazetteer", "context", "surroundings", "variety")
#: Candidates that the final classifier is fitted on, about.
FIT_ROWS = 20_000


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d if d < 5 else 2 * d - 9)
    return total % 10 == 0


def valid(kind: str, s: str) -> bool:
    """Whether a match of a base pattern stands."""
    if kind == "ip":
        return all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or "0") <= 255 for x in s.split("."))
    if kind == "card":
        n = sum(c in "0123456789" for c in s[:60])
        return 13 <= n <= 19 and len(s) < 60 and luhn(re.sub(r"[^0-9]", "", s))
    if kind == "phone":
        return 9 <= sum(c in "0123456789" for c in s) <= 15
    return True


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """From each at sign back over the letters before it, no farther than the last match or at sign."""
    last, at = 0, text.find("@")
    while at >= 0:
        before = text[last:at]
        n = len(before) - len(before.rstrip(_LOCAL))
        m = _DOMAIN.match(text, at + 1) if n else None
        if m:
            yield at - n, m.end()
        last = m.end() if m else at + 1
        at = text.find("@", last)


def _ips(text: str) -> Iterator[tuple[int, int]]:
    """Four numbers in a row of each run of figures and dots."""
    for m in _DOTTED.finditer(text):
        if m[0].count(".") < 3:
            continue
        parts, ends, at = m[0].split("."), [], m.start() - 1
        for p in parts:
            at += 1 + len(p)
            ends.append(at)
        i = 0
        while i + 3 < len(parts):
            empty = next((k for k in range(3, -1, -1) if not parts[i + k]), None)
            if empty is None:
                yield ends[i] - len(parts[i]), ends[i + 3]
                i += 4
            else:
                i += empty + 1


def _cards(text: str) -> Iterator[tuple[int, int]]:
    """Runs of figures that at most one blank or hyphen parts."""
    start = end = -1
    for m in _DIGITS.finditer(text):
        if m.start() - end == 1 and end >= 0 and text[end] in " -":
            end = m.end()
            continue
        if end - start > 1:
            yield start, end
        start, end = m.span()
    if end - start > 1:
        yield start, end


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Spans of the base kinds: leftmost, not overlapping within a kind; failing matches are dropped.

    Time is linear in the text, also for runs of a million figures, letters or signs.
    """
    out: list[tuple[str, int, int]] = []
    if "@" in text:
        out += [("email", a, b) for a, b in _emails(text)]
    if _DIGIT.search(text):
        out += [("ip", a, b) for a, b in _ips(text) if valid("ip", text[a:b])]
        out += [("card", a, b) for a, b in _cards(text) if valid("card", text[a:b])]
        if "+" in text:
            out += [("phone", m.start(), m.end()) for m in BASE["phone"].finditer(text) if valid("phone", m[0])]
    return out


def _spelled(text: str) -> Iterator[tuple[int, int]]:
    """Addresses whose at sign, and perhaps dots, are written as words; 64 letters before it at most."""
    last = 0
    for m in _AT.finditer(text):
        before = text[max(last, m.start() - 65) : m.start()]
        bare = before.removesuffix(" ") if m[0] != " at " else before
        n = len(bare) - len(bare.rstrip(_LOCAL))
        rest = _SPELLED.match(text, m.end()) if n else None
        if rest:
            yield m.start() - (len(before) - len(bare)) - n, rest.end()
            last = rest.end()


def loose_spans(text: str, taken: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Spans of the other kinds that do not overlap those taken, nor an earlier kind."""
    covered = bytearray()
    out = []
    for kind, pattern in LOOSE.items():
        for a, b in _spelled(text) if pattern is None else (m.span() for m in pattern.finditer(text)):
            if not covered:
                covered = bytearray(len(text) + 1)
                for _, x, y in taken:
                    covered[x:y] = b"\x01" * (y - x)
            if covered.find(1, a, b) < 0:
                covered[a:b] = b"\x01" * (b - a)
                out.append((kind, a, b))
    return out


def _structure(kind: str, s: str, digits: str) -> int:
    """Whether the span keeps the rules of its kind that the pattern does not ask for."""
    if kind == "email":
        name, _, host = s.partition("@")
        ok = not name.startswith((".", "-")) and not name.endswith(".") and ".." not in name and re.fullmatch(r"[A-Za-z]{2,24}", host.rsplit(".", 1)[-1]) and not any(p.startswith("-") or p.endswith("-") for p in host.split("."))
    elif kind == "email_spelled":
        ok = re.search(r"[(\[{](?:at|dot)[)\]}]| dot ", s, re.IGNORECASE) and not re.search(r"\. | \.", s)
    elif kind == "ip":
        ok = all(str(int(x)) == x for x in s.split(".") if len(x) < 9) and not s.startswith("0.")
    elif kind == "card":
        ok = len({len(p) for p in re.split(r"[ -]", s)}) <= 2 and digits[0] != "0"
    elif kind == "phone":
        ok = s.count("(") == s.count(")") and not re.search(r"[ .()-]{4}", s)
    elif kind == "phone_local":
        ok = digits[0] in "23456789" and digits[3] in "23456789"
    elif kind == "id_number":
        ok = digits[:3] not in ("000", "666") and digits[0] != "9" and digits[3:5] != "00" and digits[5:] != "0000"
    else:
        ok = re.fullmatch(r"[0-9a-f]+|[0-9A-F]+", s) or (re.search(r"[a-z]", s) and re.search(r"[A-Z]", s))
    return 1 if ok else -1


def _gazetteer(kind: str, s: str, digits: str) -> int:
    """Whether the lists know a part of the span."""
    if kind in ("email", "email_spelled"):
        labels = re.split(r"[^a-z0-9-]+", s.lower().removeprefix("(").rstrip(")]}"))
        return 1 if labels[-1] in ENDINGS or any(p in MAIL_HOSTS for p in labels[-3:]) else -1
    if kind == "ip":
        return -1 if s.startswith(("0.", "127.", "255.")) or s.endswith(".0") else 0
    if kind == "card":
        return 1 if digits.startswith(ISSUERS.get(len(digits), ())) else -1
    if kind == "phone":
        return 1 if digits.startswith(DIALLING) else -1
    if kind == "secret":
        return 1 if s.startswith(KEY_HEADS) else 0
    return 0


def votes(kind: str, text: str, start: int, end: int) -> tuple[int, ...]:
    """What the labelers say of a span, each from its own evidence: 1 for, -1 against, 0 nothing.

    structure: rules inside the span; gazetteer: lists; context: words beside it; surroundings: what
    touches it; variety: how different its letters are.
    """
    s = text[start:end]
    digits = re.sub(r"[^0-9]", "", s)
    beside = re.findall(r"[\w-]+", text[max(0, start - 48) : start].lower())[-5:] + re.findall(r"[\w-]+", text[end : end + 24].lower())[:2]
    context = 1 if any(w in CUES[kind] for w in beside) else -1 if any(w in AGAINST for w in beside) else 0
    before, after = text[max(0, start - 1) : start], text[end : end + 1]
    touches = (before.isalnum() or before in ("_", "/", "#", ".")) and before != "" or after.isalnum() or after in ("_", "/", "#") and after != ""
    surroundings = -1 if touches else 1 if before in ("", "=", ":", '"', "'", "<", "(") or text[max(0, start - 2) : start] in (": ", "= ") else 0
    few = len(set(digits if kind not in ("email", "email_spelled", "secret") else s.lower()))
    if kind == "secret":
        part = len(digits) / len(s)
        variety = 1 if few >= 10 and 0.1 <= part <= 0.8 else -1
    elif kind in ("email", "email_spelled"):
        variety = 1 if few >= 6 else -1
    else:
        variety = 1 if few >= 4 else -1 if few <= 2 else 0
    return _structure(kind, s, digits), _gazetteer(kind, s, digits), context, surroundings, variety


def candidates(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, spans): all base and loose spans of each text with their votes."""
    span = pa.struct([("kind", pa.int32()), ("start", pa.int32()), ("stop", pa.int32()), ("votes", pa.list_(pa.int32()))])

    def run(batches):
        for batch in slices(batches, 1):
            out = []
            for text in batch.column(1).to_pylist():
                text = text or ""
                if not _DIGIT.search(text) and "@" not in text and not _AT.search(text):
                    out.append([])
                    continue
                found = base_spans(text)
                found += loose_spans(text, found)
                out.append([{"kind": KINDS.index(k), "start": a, "stop": b, "votes": votes(k, text, a, b)} for k, a, b in found])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(span))], names=["id", "spans"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, spans array<struct<kind:int,start:int,stop:int,votes:array<int>>>")


#: Chances of a vote of -1, 0, 1 on a false and on a true span that a labeler begins with, and how many spans they count for.
_BEGIN = np.array([[0.55, 0.35, 0.1], [0.1, 0.35, 0.55]])


def reliabilities(patterns: list[tuple[int, tuple[int, ...], int]], rounds: int = 60) -> tuple[np.ndarray, np.ndarray]:
    """Expectation-maximisation over (kind, votes) and their counts.

    Returns the share of true spans of each kind and, for each labeler, the chances of its votes -1, 0, 1
    if a span is false and if it is true.  It starts from labelers that are mostly right, and a kind's
    share from one half; labelers are the same for all kinds.
    """
    n_kinds, n_labelers = len(KINDS), len(LABELERS)
    share, table = np.full(n_kinds, 0.5), np.array([_BEGIN] * (len(patterns[0][1]) if patterns else n_labelers))
    if not patterns:
        return share, table
    kind, v, n = np.array([k for k, _, _ in patterns]), np.array([p for _, p, _ in patterns]), np.array([c for *_, c in patterns], float)
    for _ in range(rounds):
        p = _posterior(kind, v, share, table)
        share = np.array([((n * p)[kind == k].sum() + 1) / (n[kind == k].sum() + 2) for k in range(n_kinds)]).clip(0.02, 0.98)
        for j in range(v.shape[1]):
            for y, w in ((0, n * (1 - p)), (1, n * p)):
                count = np.array([w[v[:, j] == x].sum() for x in (-1, 0, 1)]) + _BEGIN[y] * (2 + 0.02 * n.sum())
                table[j, y] = count / count.sum()
    return share, table


def _posterior(kind: np.ndarray, v: np.ndarray, share: np.ndarray, table: np.ndarray) -> np.ndarray:
    log = np.log(np.column_stack([1 - share, share]))[kind] + sum(np.log(table[j][:, v[:, j] + 1]).T for j in range(v.shape[1]))
    return 1 / (1 + np.exp(np.clip(log[:, 0] - log[:, 1], -50, 50)))


def _span_features(kind: np.ndarray, v: np.ndarray, length: np.ndarray) -> np.ndarray:
    return np.column_stack([*(v == x for x in (-1, 1)), np.minimum(length, 64) / 64, np.eye(len(KINDS))[kind], np.ones(len(kind))]).astype(float)


def fit(rows: list[tuple[int, list[int], int]], share: np.ndarray, table: np.ndarray) -> list[float]:
    """A logistic span classifier, trained on the posteriors of the labelers' votes."""
    if not rows:
        return []
    kind, v, length = np.array([r[0] for r in rows]), np.array([r[1] for r in rows]), np.array([r[2] for r in rows])
    x, y = _span_features(kind, v, length), _posterior(kind, v, share, table)
    w = np.zeros(x.shape[1])
    for _ in range(15):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        w -= np.linalg.solve(x.T @ (x * (p * (1 - p) + 1e-6)[:, None]) + 0.1 * np.eye(len(w)), x.T @ (p - y) + 0.1 * w)
    return w.tolist()


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, base, spans): arrays of (kind, start, stop) by code points, in the order of kinds, then start.

    base has the spans of the four base kinds; spans also has those that the classifier adds.
    Counts of votes cover all candidates of all texts; labelers' reliabilities come from them
    by expectation-maximisation; the classifier is fitted on about FIT_ROWS candidates, chosen by a hash.
    Null and empty texts have no spans; equal rows are rows of their own.
    """
    found = materialize(candidates(docs, id_col, text_col))
    each = found.select("id", F.explode("spans").alias("s")).select("id", "s.*")
    patterns = each.groupBy("kind", "votes").agg(F.count(F.lit(1)).alias("n")).collect()
    share, table = reliabilities(sorted((r["kind"], tuple(r["votes"]), r["n"]) for r in patterns))
    total = sum(r["n"] for r in patterns)
    draw = F.pmod(F.xxhash64("id", "kind", "start"), F.lit(1 << 40)) < int((1 << 40) * min(1.0, FIT_ROWS / max(1, total)))
    some = sorted((r["kind"], tuple(r["votes"]), r["stop"] - r["start"]) for r in each.where(draw).select("kind", "votes", "start", "stop").collect())
    weights = fit(some, share, table)

    def accepted(s):
        total = F.lit(0.0)
        if weights:
            n = len(LABELERS)
            for j in range(n):
                v = F.get(s["votes"], j)
                total = total + F.when(v == -1, weights[j]).when(v == 1, weights[n + j]).otherwise(0.0)
            total = total + F.least(s["stop"] - s["start"], F.lit(64)) / 64 * weights[2 * n] + F.get(F.array(*map(F.lit, weights[2 * n + 1 : -1])), s["kind"]) + weights[-1]
        return (s["kind"] < len(BASE)) | (total > 0)

    name = F.array(*map(F.lit, KINDS))
    order = lambda keep: F.transform(F.array_sort(F.transform(F.filter("spans", keep), lambda s: F.struct(s["kind"].alias("k"), s["start"].alias("start"), s["stop"].alias("stop")))), lambda s: F.struct(F.get(name, s["k"]).alias("kind"), s["start"].alias("start"), s["stop"].alias("stop")))
    return found.select("id", order(lambda s: s["kind"] < len(BASE)).alias("base"), order(accepted).alias("spans"))
