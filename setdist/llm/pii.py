"""Personal data by weak supervision: labelers vote on candidate spans, expectation-maximisation
learns how far each is to be trusted, and a classifier trained on that decides. DataFrame functions
only; the model is fitted on the driver from counts of vote patterns."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from setdist.llm.common import id_and_text
from setdist.runtime import Scratch

#: Fixed order of kinds in outputs.
KINDS = ("email", "ip", "card", "phone", "secret", "account", "identity", "address", "name")
BASE = KINDS[:4]
# Gazetteers of what values of a kind are made of.
MAIL_ENDS = ("com", "org", "net", "edu", "gov", "int", "info", "biz", "io", "me", "eu", "uk", "us", "ca", "au", "de", "at", "ch", "fr", "be", "es", "mx", "ar", "it", "nl", "pt", "br", "pl", "cz", "se", "no", "dk", "fi", "jp", "cn", "in", "ru")
ISSUERS = ("4", "5[1-5]", "2(?:2[2-9]|[3-6]|7[01])", "3[47]", "6(?:011|5)", "35", "3(?:0[0-5]|[68])")
DIAL_CODES = ("1", "7", "20", "27", "30", "31", "32", "33", "34", "36", "39", "40", "41", "43", "44", "45", "46", "47", "48", "49", "51", "52", "54", "55", "56", "57", "60", "61", "62", "63", "64", "65", "66", "81", "82", "84", "86", "90", "91", "351", "352", "353", "358", "420", "421", "971", "972")
SECRET_HEADS = ("AKIA", "ASIA", "AIza", "ghp", "gho", "glpat", "sk", "pk", "xox[abps]", "eyJ", "SG")
IBAN_LANDS = ("AT", "BE", "CH", "CZ", "DE", "DK", "ES", "FI", "FR", "GB", "GR", "HU", "IE", "IT", "LU", "NL", "NO", "PL", "PT", "SE")
TITLES = ("Mr", "Mrs", "Ms", "Miss", "Dr", "Prof", "Herr", "Frau", "Monsieur", "Madame", "Mme", "Mlle", "Señor", "Señora", "Sra", "Don", "Doña")
GIVEN_NAMES = ("James", "John", "Robert", "Michael", "William", "David", "Richard", "Joseph", "Thomas", "Charles", "Daniel", "Matthew", "Mary", "Patricia", "Jennifer", "Linda", "Elizabeth", "Barbara", "Susan", "Jessica", "Sarah", "Karen", "Emily", "Hans", "Peter", "Klaus", "Wolfgang", "Jürgen", "Stefan", "Andreas", "Ursula", "Monika", "Petra", "Sabine", "Pierre", "Jean", "Michel", "Jacques", "Nicolas", "Marie", "Nathalie", "Isabelle", "Sophie", "Camille", "José", "Antonio", "Manuel", "Francisco", "Juan", "Carlos", "María", "Carmen", "Ana", "Lucía", "Pilar", "Elena")
STREETS = ("Street", "St", "Avenue", "Ave", "Road", "Rd", "Lane", "Drive", "Boulevard", "Blvd", "Court", "Square", "Way")


def _any(words) -> str:
    return "(?:" + "|".join(words) + ")"


_PROPER = r"\p{Lu}[\p{L}'’-]+"
#: The patterns of the contract, in a form that never goes back over a long run of characters, and those of the
#: kinds the method adds. A start inside a run is ruled out where a start at the run's head would do as well.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){11,18}+(?![0-9])(?![ -][0-9])",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
    "secret": r"(?<![A-Za-z0-9])(?=[A-Za-z]*+[0-9])[A-Za-z0-9]{16,}+(?![A-Za-z0-9])",
    "account": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}+(?![A-Za-z0-9])",
    "identity": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "address": rf"(?=[0-9A-ZÀ-Þ])(?<![\p{{L}}0-9])(?:[0-9]{{1,5}} (?:{_PROPER} ){{1,3}}{_any(STREETS)}(?!\p{{L}})|\p{{Lu}}\p{{L}}{{2,30}}(?:straße|strasse|weg|platz|allee|gasse) [0-9]{{1,4}}(?![0-9])|[0-9]{{1,4}},? (?:rue|avenue|boulevard|place|chemin) (?:(?:de|du|des|la|le) ){{0,2}}{_PROPER}|(?:Calle|Avenida|Plaza|Paseo) (?:(?:de|del|la|los|las) ){{0,2}}{_PROPER},? [0-9]{{1,4}}(?![0-9]))",
    "name": rf"(?=[A-Z])(?<![\p{{L}}0-9])(?:{_any(TITLES)}\.? {_PROPER}(?: {_PROPER})?|{_any(GIVEN_NAMES)}(?: \p{{Lu}}\.)? {_PROPER})",
}
#: What a text must have for a pattern to be worth a pass over it.
NEEDS = {
    "email": r"@", "ip": r"[0-9]\.[0-9]", "card": r"[0-9]", "phone": r"\+[0-9]", "secret": r"[0-9]", "account": r"[A-Z]{2}[0-9]{2}", "identity": r"[0-9]-[0-9]{2}-[0-9]",
    "address": r"[0-9],? (?:\p{Lu}|rue |avenue |boulevard |place |chemin )|[egz] [0-9]|(?=[ACP])(?:Calle|Avenida|Plaza|Paseo) ", "name": rf"(?=[A-Z])(?:{_any(TITLES)}\.?|{_any(GIVEN_NAMES)}) \p{{Lu}}",
}
#: A value of a kind as its gazetteer knows it, and as it speaks against the kind.
KNOWN = {
    "email": (rf"(?i)\.{_any(MAIL_ENDS)}$", r"(?i)\.(?:png|jpe?g|gif|js|css|py)$"), "ip": (None, r"^(?:0|127|255)\."), "card": (rf"^{_any(ISSUERS)}", r"^0"), "phone": (rf"^\+{_any(DIAL_CODES)}(?![0-9]{{15}})", r"^\+0"),
    "secret": (rf"^{_any(SECRET_HEADS)}", None), "account": (rf"^{_any(IBAN_LANDS)}", None), "identity": (r"^(?!000|666|9)", r"^(?:000|666|9)|-00-|-0000$"), "address": (rf"{_any(STREETS)}$|(?:straße|strasse|weg|platz|allee|gasse) |rue |Calle ", None),
    "name": (rf"^(?:{_any(TITLES)}\.? )?{_any(GIVEN_NAMES)} ", None),
}
#: Code points before a span that the context labeler sees, back to the match before at most.
CONTEXT = 48
#: Words that stand near personal data of each kind.
CUES = {
    "email": r"(?i)mail|contact|write|reach|address|kontakt|correo|courriel",
    "ip": r"(?i)\b(?:ip|host|server|addr|client|from|login)",
    "card": r"(?i)card|visa|credit|payment|master|amex|karte|tarjeta|carte",
    "phone": r"(?i)phone|tel|call|mobile|fax|cell|ruf|llama",
    "secret": r"(?i)token|secret|passw|api_?key|key|credential|auth|private",
    "account": r"(?i)iban|account|bank|konto|compte|cuenta",
    "identity": r"(?i)ssn|social|security|identity|tax|ausweis|identité|dni",
    "address": r"(?i)address|live|street|adresse|wohn|habite|vive|dirección|ship|deliver",
    "name": r"(?i)name|dear|sincerely|regards|from|by|contact|herrn?|liebe|cher|estimad",
}
#: What a value looks like in an assignment or a field.
FIELD = r"(?:[=:]\s*[\"']?|[(<\[\"'|]\s*)$"
VOTERS = ("shape", "gazetteer", "context", "alphabet")
ROUNDS, THRESHOLD = 60, 0.5
#: Spans that the first guess of a labeler's chances, and of a kind's prior, counts as; so a few spans don't turn it.
GUESS = 20.0


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def running(values: Column, op: Callable[[Column, Column], Column]) -> Column:
    """The running `op` (sums, greatest) of an array of whole numbers: each round takes in what lies twice as far
    back, so n entries take n log n steps, where a sum of a slice for each would take their square."""
    shifts = F.filter(F.transform(F.sequence(F.lit(0), F.lit(30)), lambda k: F.pow(F.lit(2.0), k).cast("int")), lambda s: s < F.size(values))
    return F.aggregate(shifts, values, lambda acc, s: F.transform(acc, lambda x, i: F.when(i >= s, op(x, F.get(acc, i - s))).otherwise(x)))


def _matches(text: Column, pattern: str) -> Column:
    """Array of (start, end, value, near) of all matches: offsets in code points from the running sum of the
    lengths of matches and of the gaps before them, `near` the end of what stands before."""
    none = F.expr("cast(array() as array<struct<start:int,end:int,value:string,near:string>>)")

    def located(p: Column) -> Column:
        hits, gaps = p["hits"], p["gaps"]
        steps = F.transform(hits, lambda h, i: F.length(h) + F.length(F.get(gaps, i)))

        def match(h: Column, i: Column, ends: Column) -> Column:
            end, before = F.get(ends, i), F.concat(F.coalesce(F.get(hits, i - 1), F.lit("")), F.get(gaps, i))
            return F.struct((end - F.length(h)).alias("start"), end.alias("end"), h.alias("value"), F.right(before, F.lit(CONTEXT)).alias("near"))

        return let(running(steps, lambda x, y: x + y), lambda ends: F.transform(hits, lambda h, i: match(h, i, ends)))

    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    return let(hits, lambda h: F.when(F.size(h) == 0, none).otherwise(let(F.struct(h.alias("hits"), F.split(text, pattern, -1).alias("gaps")), located)))


def _luhn(digits: Column) -> Column:
    n = F.length(digits)

    def add(total: Column, i: Column) -> Column:
        d = F.substr(digits, n + 1 - i, F.lit(1)).cast("int")
        return total + F.when(i % 2 == 1, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))

    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0


def _mod97(value: Column) -> Column:
    """Of digits and capitals, those as 10 to 35."""

    def add(total: Column, i: Column) -> Column:
        c = F.ascii(F.substr(value, i, F.lit(1)))
        return F.when(c >= 65, total * 100 + c - 55).otherwise(total * 10 + c - 48) % 97

    return F.aggregate(F.sequence(F.lit(1), F.length(value)), F.lit(0), add)


def _valid(kind: str, value: Column) -> Column:
    digits = F.regexp_replace(value, "[^0-9]", "")
    if kind == "ip":
        return value.rlike(r"^(?:0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])(?:\.|$)){4}$")
    if kind == "card":
        return let(digits, lambda d: F.length(d).between(12, 19) & _luhn(d))
    if kind == "phone":
        return F.length(digits).between(9, 15)
    if kind == "account":
        return let(F.replace(value, F.lit(" "), F.lit("")), lambda v: F.length(v).between(15, 34) & (_mod97(F.concat(F.substr(v, F.lit(5)), F.substr(v, F.lit(1), F.lit(4)))) == 1))
    return F.lit(True)


def _voted(kind: str, text: Column) -> Column:
    """Array of (start, rank, end, votes) of a kind's candidates. A vote is 1 for, -1 against, 0 none."""
    rank = KINDS.index(kind)

    vote = lambda yes, no: F.when(yes, 1).when(no, -1).otherwise(0).cast("int")

    def judged(c: Column) -> Column:
        value, near, size = c["value"], c["near"], c["end"] - c["start"]
        hexed = value.rlike(r"^(?:[0-9a-f]+|[0-9A-F]+)$") & size.isin(32, 36, 38, 39, 40, 64)
        shape = {
            "email": value.rlike(r"\.[A-Za-z]{2,}$"), "ip": ~value.rlike(r"(?:^|\.)0[0-9]"), "card": size >= 13, "phone": value.rlike(r"[ ().-]"), "secret": hexed | value.rlike(r"[0-9].*[A-Za-z].*[0-9]"),
            "account": size >= 18, "identity": F.lit(True), "address": value.rlike(r"[0-9]"), "name": value.rlike(r"^\S+ \S+ ?\S*$"),
        }[kind]
        if kind in ("secret", "email", "account"):
            alphabet = value.rlike(r"[a-z].*[0-9]|[0-9].*[a-z]|[A-Z].*[0-9]|[0-9].*[A-Z]")
        else:
            alphabet = value.rlike(r"[a-zß-ÿ]{2}") if kind in ("address", "name") else value.rlike(r"[1-9].*[2-9]")
        known = vote(*[F.lit(False) if p is None else value.rlike(p) for p in KNOWN[kind]])
        context = vote(near.rlike(CUES[kind]) | near.rlike(FIELD), near.rlike(r"[A-Za-z0-9]$"))
        votes = F.array(vote(shape, ~shape), known, context, vote(alphabet, ~alphabet))
        return F.struct(c["start"].alias("start"), c["rank"].alias("rank"), c["end"].alias("end"), votes.alias("votes"))

    found = F.transform(_matches(text, PATTERNS[kind]), lambda m: F.struct(m["start"].alias("start"), F.lit(rank).alias("rank"), m["end"].alias("end"), m["value"].alias("value"), m["near"].alias("near")))
    valid = F.filter(found, lambda c: _valid(kind, c["value"]))
    none = F.expr("cast(array() as array<struct<start:int,rank:int,end:int,votes:array<int>>>)")
    return F.when(text.rlike(NEEDS[kind]), F.transform(valid, judged)).otherwise(none)


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id and its candidate spans: the base kinds' valid matches and possible secrets, each with
    the votes of VOTERS, in order of start and kind."""
    text = F.col("text")
    return id_and_text(docs).select("doc_id", F.array_sort(F.concat(*[_voted(k, text) for k in KINDS])).alias("spans"))


class Aggregator:
    """Labelers are independent given the truth. For each kind a prior, and for each labeler the
    chances of its three votes on true and on false spans, by expectation-maximisation; then a
    logistic classifier of kind and votes, trained on the posteriors."""

    def __init__(self, patterns: list[tuple[int, tuple[int, ...], int]], rounds: int = ROUNDS):
        """patterns: (kind, votes, how many spans have them)."""
        ranks, voters = range(len(KINDS)), range(len(VOTERS))
        prior = {r: 0.9 if KINDS[r] in BASE else 0.5 for r in ranks}
        chance = {(v, truth, x): (0.6 if x == truth else 0.15 if x == -truth else 0.25) for v in voters for truth in (1, -1) for x in (1, 0, -1)}
        guess, first = dict(chance), dict(prior)
        post: dict[tuple, float] = {}
        for _ in range(rounds):
            for r, votes, _n in patterns:
                yes, no = math.log(prior[r]), math.log(1 - prior[r])
                for v, x in enumerate(votes):
                    yes, no = yes + math.log(chance[v, 1, x]), no + math.log(chance[v, -1, x])
                post[r, votes] = 1 / (1 + math.exp(max(-500.0, min(500.0, no - yes))))
            for r in ranks:
                mine = [(post[q, votes], n) for q, votes, n in patterns if q == r]
                prior[r] = (sum(p * n for p, n in mine) + GUESS * first[r]) / (sum(n for _, n in mine) + GUESS)
                prior[r] = min(max(prior[r], 1e-3), 1 - 1e-3)
            for v in voters:
                for truth in (1, -1):
                    weight = {x: GUESS * guess[v, truth, x] for x in (1, 0, -1)}
                    for r, votes, n in patterns:
                        p = post[r, votes]
                        weight[votes[v]] += n * (p if truth == 1 else 1 - p)
                    for x in weight:
                        chance[v, truth, x] = weight[x] / sum(weight.values())
        self.prior, self.chance, self.posterior = prior, chance, post
        self.weights = self._train(patterns)

    @staticmethod
    def features(rank: int, votes: tuple[int, ...]) -> list[float]:
        return [float(rank == r) for r in range(len(KINDS))] + [float(x == s) for x in votes for s in (1, -1)]

    def _train(self, patterns, steps: int = 400, rate: float = 1.0) -> list[float]:
        rows = [(self.features(r, votes), self.posterior[r, votes], n) for r, votes, n in patterns]
        total = sum(n for *_, n in rows) or 1
        w = [0.0] * (len(KINDS) + 2 * len(VOTERS))
        for _ in range(steps):
            grad = [1e-3 * x for x in w]
            for f, p, n in rows:
                miss = 1 / (1 + math.exp(-sum(a * b for a, b in zip(w, f, strict=True)))) - p
                for i, x in enumerate(f):
                    if x:
                        grad[i] += miss * n / total
            w = [a - rate * g for a, g in zip(w, grad, strict=True)]
        return w

    def probability(self, span: Column) -> Column:
        """The classifier as an expression over a candidate."""
        score = F.lit(0.0)
        for r in range(len(KINDS)):
            score = score + F.when(span["rank"] == r, self.weights[r]).otherwise(0.0)
        for v in range(len(VOTERS)):
            x = F.element_at(span["votes"], v + 1)
            at = len(KINDS) + 2 * v
            score = score + F.when(x == 1, self.weights[at]).when(x == -1, self.weights[at + 1]).otherwise(0.0)
        return 1 / (1 + F.exp(-score))


def fit(found: DataFrame) -> Aggregator:
    """From the candidates of all documents: at most kinds x 3^voters rows come to the driver."""
    counted = found.select(F.explode("spans").alias("s")).groupBy("s.rank", "s.votes").agg(F.count("*").alias("n")).orderBy("rank", "votes").collect()
    return Aggregator([(r["rank"], tuple(r["votes"]), r["n"]) for r in counted])


def _listed(spans: Column) -> Column:
    kinds = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(kinds, s["rank"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def find(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Per row: doc_id, n_email, n_ip, n_card, n_phone (valid base spans, which always stay),
    base_sha256 (of kind:start:end of those), spans (those and the spans of other kinds that the
    classifier accepts), n_added (of other kinds), n_spans (all). Offsets are code points, end exclusive. Null texts are empty;
    repeated rows are answered each; other columns are not read. Candidates are written once, since
    the model needs all of them before any is decided."""
    scratch = Scratch(docs.sparkSession, "pii")
    found = scratch.put(candidates(docs), "candidates")
    model = fit(found)
    base = F.filter("spans", lambda s: s["rank"] < len(BASE))
    kept = F.filter("spans", lambda s: (s["rank"] < len(BASE)) | (model.probability(s) >= threshold))
    count = lambda k: F.size(F.filter("spans", lambda s: s["rank"] == KINDS.index(k))).cast("long").alias(f"n_{k}")
    return found.select("doc_id", *map(count, BASE), F.sha2(_listed(base).cast("binary"), 256).alias("base_sha256"), _listed(kept).alias("spans"), (F.size(kept) - F.size(base)).cast("long").alias("n_added"), F.size(kept).cast("long").alias("n_spans"))


#: Code points of a block that a redacted text is cut from.
BLOCK = 4096


def redacted(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id and text with every accepted span replaced by its kind in brackets; spans that overlap go
    together under the kind of the first. Null texts are empty. What stays is cut from blocks of the text, so
    many spans in a long text cost a block each."""
    text = F.col("text")
    scratch = Scratch(docs.sparkSession, "redacted")
    rows = id_and_text(docs).select("doc_id", "text", F.array_sort(F.concat(*[_voted(k, text) for k in KINDS])).alias("spans"))
    rows = scratch.put(rows, "candidates")
    model = fit(rows)
    kinds = F.array(*map(F.lit, KINDS))
    kept = F.filter("spans", lambda s: (s["rank"] < len(BASE)) | (model.probability(s) >= threshold))

    def whole(p: Column) -> Column:
        kept, blocks, ends = p["kept"], p["blocks"], p["ends"]

        def between(a: Column, b: Column) -> Column:
            first, last = F.floor(a / BLOCK).cast("int"), F.floor((b - 1) / BLOCK).cast("int")
            inside = F.substr(F.get(blocks, first), a - first * BLOCK + 1, b - a)
            over = F.concat(F.substr(F.get(blocks, first), a - first * BLOCK + 1), F.array_join(F.slice(blocks, first + 2, F.greatest(last - first - 1, F.lit(0))), ""), F.substr(F.get(blocks, last), F.lit(1), b - last * BLOCK))
            return F.when(b <= a, "").when(first == last, inside).otherwise(over)

        before = lambda i: F.coalesce(F.get(ends, i - 1), F.lit(0))
        piece = lambda s, i: F.when(s["start"] >= before(i), F.concat(between(before(i), s["start"]), F.lit("["), F.element_at(kinds, s["rank"] + 1), F.lit("]"))).otherwise("")
        return F.concat(F.array_join(F.transform(kept, piece), ""), between(before(F.size(kept)), p["n"]))

    blocks = F.transform(F.sequence(F.lit(0), F.floor(F.length("text") / BLOCK).cast("int")), lambda k: F.substr(text, k * BLOCK + 1, F.lit(BLOCK)))
    facts = let(kept, lambda k: F.struct(k.alias("kept"), blocks.alias("blocks"), running(F.transform(k, lambda s: s["end"]), F.greatest).alias("ends"), F.length("text").alias("n")))
    return rows.select("doc_id", F.when(F.size(kept) == 0, text).otherwise(let(facts, whole)).alias("text"))
