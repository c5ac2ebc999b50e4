"""Personal data: patterns propose spans, checksums confirm them, words nearby move the score."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import slices, tidy

# Fixed patterns of the base kinds, in their order.
EMAIL = r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"
IP = r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"
CARD = r"[0-9]([\x20-]?[0-9])+"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
KINDS = ("email", "ip", "card", "phone", "iban")
IBAN = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"
# Words that speak for a kind, looked for up to CONTEXT code points before a span.
HINTS = {
    "email": ("mail", "contact", "kontakt", "contacto", "courriel"),
    "ip": ("ip", "host", "server", "address", "adresse"),
    "card": ("card", "credit", "visa", "karte", "carte", "tarjeta"),
    "phone": ("phone", "tel", "call", "mobile", "fax"),
    "iban": ("iban", "bank", "account", "konto", "compte", "cuenta"),
}
CONTEXT = 40
BASE_SCORE = {"email": 0.9, "ip": 0.7, "card": 0.85, "phone": 0.75, "iban": 0.95}


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def mod97(account: str) -> bool:
    """The check of international account numbers: moved and spelt as digits, the number leaves 1 by 97."""
    s = account.replace(" ", "")
    if not 15 <= len(s) <= 34:
        return False
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def digits_of(s: str) -> str:
    return re.sub("[^0-9]", "", s)


class Finder:
    """Finds spans (kind, start, end, score, base) in a text; positions are code points, the end exclusive."""

    def __init__(self):
        self.email, self.ip, self.card, self.phone, self.iban = map(re.compile, (EMAIL, IP, CARD, PHONE, IBAN))
        self.digit = re.compile("[0-9]")
        self.inner = re.compile(r"(?<![0-9])[0-9](?:[\x20-]?[0-9]){12,18}(?![0-9])")
        self.group = re.compile("[0-9]+")
        self.hints = {k: re.compile(r"\b(?:" + "|".join(v) + r")", re.I) for k, v in HINTS.items()}

    def base(self, text: str) -> list[tuple[str, int, int]]:
        out = []
        # No match can lack its fixed characters; the scan for them is far cheaper than the pattern.
        if "@" in text:
            out += [("email", *m.span()) for m in self.emails(text)]
        if self.digit.search(text):
            if "." in text:
                out += [("ip", *m.span()) for m in self.ip.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p[-4:] if len(p) > 4 else p) <= 255 for p in m[0].split("."))]
            out += [("card", *m.span()) for m in self.card.finditer(text) if 13 <= len(d := digits_of(m[0])) <= 19 and luhn(d)]
            if "+" in text:
                out += [("phone", *m.span()) for m in self.phone.finditer(text) if 9 <= len(digits_of(m[0])) <= 15]
        return out

    def emails(self, text: str):
        """The pattern's leftmost matches, started only where the run of name characters before an @ begins."""
        at, done = text.find("@"), 0
        while at >= 0:
            start = at
            while start > done and (c := text[start - 1]).isascii() and (c.isalnum() or c in "._%+-"):
                start -= 1
            m = self.email.match(text, start) if start < at else None
            if m:
                yield m
                done = m.end()
                at = text.find("@", done)
            else:
                at = text.find("@", at + 1)

    def added(self, text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
        """What the base patterns miss: account numbers by mod 97, and cards inside longer runs of digits."""
        out = [("iban", *m.span()) for m in self.iban.finditer(text) if mod97(m[0])]
        cards = [(s, e) for k, s, e in base if k == "card"]
        for run in self.card.finditer(text):
            if run.span() in cards or len(run[0]) < 13:
                continue
            groups = [g.span() for g in self.group.finditer(text, *run.span())]
            i = 0
            while i < len(groups):  # the shortest span of whole groups that passes, from the left
                n = 0
                for j in range(i, len(groups)):
                    n += groups[j][1] - groups[j][0]
                    if n > 19:
                        break
                    if n >= 13 and luhn(digits_of(text[groups[i][0] : groups[j][1]])):
                        out.append(("card", groups[i][0], groups[j][1]))
                        i = j
                        break
                i += 1
        return out

    def score(self, text: str, kind: str, start: int, end: int) -> float:
        near = text[max(0, start - CONTEXT) : start]
        s = BASE_SCORE[kind] + (0.1 if self.hints[kind].search(near) else 0.0)
        if kind in ("ip", "card") and (text[end : end + 1].isalnum() or text[start - 1 : start].isalnum()):
            s -= 0.2
        return round(min(max(s, 0.0), 1.0), 2)

    def spans(self, text: str) -> list[tuple[str, int, int, float, bool]]:
        base = self.base(text)
        more = self.added(text, base) if self.digit.search(text) else []
        out = [(k, s, e, self.score(text, k, s, e), True) for k, s, e in base] + [(k, s, e, self.score(text, k, s, e), False) for k, s, e in more]
        return sorted(out, key=lambda x: (KINDS.index(x[0]), x[1], x[2]))


SPAN_SCHEMA = "array<struct<kind string, start bigint, end bigint, score double, base boolean>>"


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row (id, spans) by row of docs, spans sorted by kind and start.

    Base spans are the fixed patterns' leftmost matches that their check confirms; added ones are account numbers
    and cards within longer digit runs. Null text is empty and has no spans; repeated rows and null ids are
    answered row by row; an empty table gives none; a very long text is one row like any other. Other columns are not read.
    """

    def run(batches):
        import pyarrow as pa

        finder = Finder()
        kind = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64()), ("score", pa.float64()), ("base", pa.bool_())])
        for batch in batches:
            for part in slices(batch):
                found = [[dict(zip(("kind", "start", "end", "score", "base"), s)) for s in finder.spans(t or "")] for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(found, pa.list_(kind))], ["id", "spans"])

    schema = f"id {dict(docs.dtypes)[id_col]}, spans {SPAN_SCHEMA}"
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(tidy(run), schema)


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone (of base spans), base_sha256, spans, n_spans of all, and scores: of each span, after its context, as listed in spans."""
    found = find_pii(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    base = F.filter("spans", lambda s: s["base"])
    shown = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda kind: F.size(F.filter(base, lambda s: s["kind"] == kind)).cast("long")
    counts = [count(k).alias(f"n_{k}") for k in KINDS[:4]]
    return found.select(F.col("id").alias("doc_id"), *counts, F.sha2(shown(base), 256).alias("base_sha256"), shown(F.col("spans")).alias("spans"), F.size("spans").cast("long").alias("n_spans"), F.array_join(F.transform("spans", lambda s: F.format_number(s["score"], 2)), ",").alias("scores"))
