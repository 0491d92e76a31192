"""PII (4): weak supervision with DataFrame and SQL functions only.

Candidates are spans that patterns propose: the base patterns, whose valid matches always stand, and wider ones (obfuscated
mail addresses and IP numbers, numbers of a card's length that fail its check or have dots or slashes, telephone numbers without a country code) and opaque strings
that may be secrets (keys, tokens, passwords), a kind without a base pattern. Labelers of three sorts vote on every candidate:
 - regex: does its form pass the kind's own check; are its borders clean; is its inner form regular;
 - gazetteer: top-level domains, assigned address blocks, card issuers' digits, area code forms, makers' prefixes and digest lengths of keys;
 - context: a cue word of the kind shortly before the span.
Expectation-maximisation, a kind at a time, estimates how reliable each labeler is from the votes alone; only the reliability of a card's check digit is
given, since it is known by arithmetic. Its posteriors then train the final classifier, a logistic regression over votes and features of the
span (long, mostly digits, of many different characters), that decides on all but base spans. Candidates are counted by their votes and features before
anything is gathered: at most 2^8 rows a kind, base or wider, whatever the corpus holds.

Texts are scanned once: candidates with their votes are written to a stage table, from which the classifier learns and which it then decides on.
Matching in Java's regular expressions is kept linear: possessive runs, a run start or the end of the last match in front, and
characters that cannot join a match replaced beforehand by one of the same length.

Cases: null text counts as empty, and has no span; positions are code points, ends exclusive; equal rows get equal results; an empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from regroup.plans.staging import stage

#: The kinds in the order in which they are listed.
KINDS = ("email", "ip", "card", "phone")
ALL_KINDS = (*KINDS, "secret")
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+\x01-])|\G)[A-Za-z0-9._%+\x01-]++@(?=[A-Za-z0-9-]++\.)[A-Za-z0-9.-]++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9][0-9 -]{11,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
WIDER = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+ ?[\[(] ?(?:at|AT) ?[\])] ?[A-Za-z0-9-]{1,63}(?: ?(?:[\[(] ?(?:dot|DOT) ?[\])]|\.) ?[A-Za-z0-9-]{1,63}){1,4}",
    "ip": r"(?<![0-9])[0-9]{1,3}(?:[\[(]\.[\])][0-9]{1,3}){3}(?![0-9])",
    "card": r"(?<![0-9./])(?:[0-9]{4}([./])[0-9]{4}\1[0-9]{4}\1[0-9]{1,7}|[0-9]{12,19})(?![0-9./])",
    "phone": r"(?<![0-9+().-])(?:\([0-9]{3}\) ?|[0-9]{3}[.-])[0-9]{3}[.-][0-9]{4}(?![0-9.-])",
    "secret": r"(?<![A-Za-z0-9+/_.@-])(?=[A-Za-z+/_-]{0,200}[0-9])[A-Za-z0-9+/_-]{20,200}+={0,2}(?![A-Za-z0-9+/_.@-])",
}
#: Words that announce a kind.
CUES = {
    "email": ("mail", "e-mail", "email", "contact", "write", "correo", "kontakt", "courriel"),
    "ip": ("ip", "host", "server", "address", "login", "servidor", "adresse"),
    "card": ("card", "visa", "mastercard", "credit", "payment", "iban", "tarjeta", "karte", "carte"),
    "phone": ("phone", "tel", "call", "mobile", "fax", "cell", "telefon", "téléphone", "teléfono"),
    "secret": ("token", "secret", "password", "passwd", "pwd", "key", "apikey", "bearer", "credential", "auth", "contraseña", "passwort", "mot de passe"),
}
#: How keys of known makers begin.
PREFIXES = ("AKIA", "ASIA", "AIza", "ghp_", "gho_", "ghs_", "glpat-", "sk-", "sk_live_", "pk_live_", "xoxb-", "xoxp-", "eyJ", "npm_", "hf_")
#: A card's check digit: chance that a real number passes, and a random one.
CHECK = {"card": (0.99, 0.1)}
DOMAINS = ("com", "org", "net", "edu", "gov", "io", "de", "fr", "es", "uk", "eu", "info", "us", "ch", "at")
LABELERS = 5
EXTRAS = 3
FEATURES = LABELERS + 1 + EXTRAS
#: Matches whose places are added up in one go.
CHUNK = 256
CONTEXT = 40
ROUNDS = 25
STEPS = 60
#: A wider candidate is added from this probability on.
CUT = 0.8
_SPAN = "array<struct<start:int,end:int,value:string>>"


def _spans(text: Column, pattern: str) -> Column:
    """Leftmost non-overlapping matches with their places, from the pieces between them."""
    none = F.expr(f"cast(array() as {_SPAN})")
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    both = F.zip_with(gaps, found, lambda g, v: F.struct(F.length(g).alias("gap"), F.length(v).alias("size"), v.alias("value")))
    both = F.filter(both, lambda x: x.value.isNotNull())

    def add(s, x):
        begin = s["at"] + x.gap
        return F.struct((begin + x.size).alias("at"), F.concat(s["got"], F.array(F.struct(begin.alias("start"), (begin + x.size).alias("end"), x.value.alias("value")))).alias("got"))

    # places add up inside pieces of CHUNK matches, then piece by piece, so that long lists are not copied for each match
    def piece(s, part):
        inner = F.aggregate(part, F.struct(s["at"].alias("at"), none.alias("got")), add)
        return F.struct(inner["at"].alias("at"), F.concat(s["got"], F.array(inner["got"])).alias("got"))

    parts = F.transform(F.sequence(F.lit(1), F.greatest(F.size(both), F.lit(1)), F.lit(CHUNK)), lambda i: F.slice(both, i, F.lit(CHUNK)))
    return F.flatten(F.aggregate(parts, F.struct(F.lit(0).alias("at"), F.expr(f"cast(array() as array<{_SPAN}>)").alias("got")), piece)["got"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(value: Column) -> Column:
    digits = F.reverse(_digits(value))
    each = F.transform(F.sequence(F.lit(1), F.length(digits)), lambda i: F.substring(digits, i, F.lit(1)).cast("int") * (F.lit(2) - i % 2))
    return F.aggregate(each, F.lit(0), lambda s, x: s + F.when(x > 9, x - 9).otherwise(x)) % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    """What a match must fulfil besides the pattern."""
    if kind == "ip":
        parts = F.split(F.regexp_replace(value, r"[\[\]()]", ""), r"\.")
        small = lambda p: F.length(F.regexp_replace(p, "^0+(?=.)", "")) <= 3
        return F.forall(parts, lambda p: F.when(small(p), F.substring(p, -3, 3).cast("int") <= 255).otherwise(False))
    if kind == "card":
        n = F.length(_digits(value))
        return F.when((n >= 12) & (n <= 19), _luhn(value)).otherwise(False)
    if kind == "phone":
        return F.length(_digits(value)).between(9, 15)
    return F.lit(True)


def _proposed(kind: str, value: Column) -> Column:
    """What a wider match must fulfil to be a candidate."""
    return F.length(_digits(value)).between(12, 19) if kind == "card" else _valid(kind, value)


def _is_valid(kind: str):
    return lambda s: _valid(kind, s.value)


def _short(kind: int):
    """A span as (start, kind number, end), the order in which spans are listed."""
    return lambda s: F.struct(s.start.alias("start"), F.lit(kind).alias("kind"), s.end.alias("end"))


def _prepared(kind: str, text: Column) -> Column:
    """text with what cannot join a match of the kind replaced by characters outside all its classes."""
    if kind == "email":
        return F.regexp_replace(F.translate(text, "\x01", " "), r"\.(?![A-Za-z0-9-])|(?<![A-Za-z0-9-])\.", "\x01")
    if kind == "card":
        return F.regexp_replace(text, r"[ -](?![0-9])|(?<![0-9])[ -]", "\x01")
    return text


#: Cheap tests that spare most texts the patterns.
_HINT = {
    "email": lambda t: F.contains(t, F.lit("@")), "ip": lambda t: t.rlike(r"[0-9]\.[0-9]"), "card": lambda t: t.rlike("[0-9][ -]?[0-9]"), "phone": lambda t: F.contains(t, F.lit("+")),
}
_WIDE_HINT = {
    "email": lambda t: t.rlike(r"[\[(] ?(?:at|AT) ?[\])]"), "ip": lambda t: t.rlike(r"[0-9][\[(]\."), "card": lambda t: t.rlike("[0-9]{4}[./]?[0-9]{4}"), "phone": lambda t: t.rlike("[0-9]{3}[.-][0-9]{4}"), "secret": lambda t: t.rlike("[0-9][A-Za-z0-9+/_-]{9}"),
}


def candidates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text, <kind>_base and <kind>_wide arrays of spans); wide ones overlap no base span of any kind."""
    out = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    none = F.expr(f"cast(array() as {_SPAN})")
    t = F.col("text")
    out = out.withColumns({f"{k}_raw": F.when(_HINT[k](t), _spans(_prepared(k, t), BASE[k])).otherwise(none) for k in KINDS})
    # the last digit ends a card: what follows the digits was replaced, so a match never ends in a separator
    out = out.withColumns({f"{k}_base": F.filter(f"{k}_raw", _is_valid(k)) for k in KINDS}).drop(*[f"{k}_raw" for k in KINDS])
    taken = F.concat(*[f"{k}_base" for k in KINDS])
    out = out.withColumns({f"{k}_any": F.when(_WIDE_HINT[k](t), _spans(t, WIDER[k])).otherwise(none) for k in ALL_KINDS}).withColumn("taken", taken)

    def free(kind):
        return lambda s: _proposed(kind, s.value) & ~F.exists("taken", lambda b: (b.start < s.end) & (s.start < b.end))

    return out.withColumns({f"{k}_wide": F.filter(f"{k}_any", free(k)) for k in ALL_KINDS}).drop("taken", *[f"{k}_any" for k in ALL_KINDS])


def _votes(kind: str, span: Column, text: Column, base: bool) -> Column:
    """Votes of the labelers on a span, as zeros and ones."""
    value = span["value"]
    before = F.lower(F.substring(text, F.greatest(span["start"] - CONTEXT + 1, F.lit(1)), F.least(span["start"], F.lit(CONTEXT))))
    left = F.when(span["start"] > 0, F.substring(text, span["start"], F.lit(1))).otherwise(F.lit(""))
    right = F.substring(text, span["end"] + 1, F.lit(1))
    clean = ~left.rlike(r"[\p{L}0-9_]") & ~right.rlike(r"[\p{L}0-9_]")
    cue = before.rlike(r"(?:^|[^\p{L}])(?:" + "|".join(CUES[kind]) + r")(?:[^\p{L}]|$)")
    digits = _digits(value)
    hexed = value.rlike("^(?:[0-9a-f]{32}|[0-9a-f]{40}|[0-9a-f]{64}|[0-9A-F]{32}|[0-9A-F]{40}|[0-9A-F]{64})$")
    varied = F.size(F.array_distinct(F.split(value, ""))) >= 10
    known = {
        "email": F.lower(value).rlike(r"(?:\.|dot[\])] ?)(?:" + "|".join(DOMAINS) + ")$"),
        "ip": ~value.rlike(r"^0*(?:0|10|127|22[4-9]|23[0-9]|24[0-9]|25[0-5])[^0-9]"),
        "card": digits.rlike("^(?:4|5[1-5]|2[2-7]|3[47]|6011|65|35|30|36|38)"),
        "phone": ~digits.rlike("^(?:000|111|123)"),
        "secret": hexed | value.rlike("^(?:" + "|".join(PREFIXES) + ")"),
    }[kind]
    regular = {
        "email": F.length(value).between(6, 80),
        "ip": ~value.rlike(r"(?:^|[^0-9])0[0-9]"),
        "card": F.length(digits).isin(13, 14, 15, 16, 19),
        "phone": F.length(digits).between(10, 13),
        "secret": varied & ~value.rlike("[+/_-].*[+/_-].*[+/_-]"),
    }[kind]
    # a secret has no base pattern: its own check is that a value is given to a name, or quoted
    checked = {"card": _luhn(value), "secret": left.isin('"', "'", "=", ":") | before.rlike(r"[=:] ?$")}.get(kind, F.lit(base))
    extras = (F.length(value) >= 20, F.length(digits) * 2 >= F.length(value), varied)
    both = [x.cast("int").cast("double") for x in (checked, clean, regular, known, cue)], [x.cast("int").cast("double") for x in extras]
    return F.struct(F.array(*both[0]).alias("votes"), F.array(*both[1]).alias("extras"))


def scanned(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", keep_text: bool = False) -> DataFrame:
    """One row per document: doc_id and its candidates (kind number, start, end, base, votes, extras); with its text if asked for."""

    def row(i: int, kind: str, base: bool):
        def one(s):
            seen = _votes(kind, s, F.col("text"), base)
            return F.struct(F.lit(i).alias("kind"), s.start.alias("start"), s.end.alias("end"), F.lit(base).alias("base"), seen["votes"].alias("votes"), seen["extras"].alias("extras"))

        return one

    wide = [F.transform(f"{k}_wide", row(i, k, False)) for i, k in enumerate(ALL_KINDS)]
    base = [F.transform(f"{k}_base", row(i, k, True)) for i, k in enumerate(KINDS)]
    found = candidates(docs, doc_id, text)
    return found.select("doc_id", *(["text"] if keep_text else []), F.concat(*base, *wide).alias("found"))


def voted(seen: DataFrame) -> DataFrame:
    """One row per candidate span: doc_id, kind number, start, end, base, votes, extras."""
    return seen.select("doc_id", F.explode("found").alias("s")).select("doc_id", "s.*")


def _sigmoid(x: Column) -> Column:
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-F.greatest(F.least(x, F.lit(30.0)), F.lit(-30.0))))


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def _numbers(n: int, value: float) -> Column:
    return F.array(*[F.lit(float(value))] * n)


def fit(spans: DataFrame) -> DataFrame:
    """spans(kind, base, votes, extras) -> (kind, prior, hit, false_hit, weights): reliabilities by EM and the classifier's weights."""
    counted = spans.groupBy("kind", "base", "votes", "extras").agg(F.count("*").cast("double").alias("n"))
    per_kind = counted.groupBy("kind").agg(F.sort_array(F.collect_list(F.struct("votes", "base", "extras", "n"))).alias("seen"))

    def posterior(p, state):
        pairs = F.zip_with(state["hit"], state["false_hit"], lambda a, c: F.struct(a.alias("a"), c.alias("c")))
        terms = F.zip_with(p["votes"], pairs, lambda v, x: F.when(v > 0, F.log(x.a / x.c)).otherwise(F.log((1 - x.a) / (1 - x.c))))
        return _sigmoid(F.log(state["prior"] / (1 - state["prior"])) + F.aggregate(terms, F.lit(0.0), lambda s, x: s + x))

    def total(seen, value):
        return F.aggregate(seen, F.lit(0.0), lambda s, p: s + value(p))

    places = F.sequence(F.lit(0), F.lit(LABELERS - 1))

    def given(j, which, learnt):
        out = learnt
        for kind, reliability in CHECK.items():
            out = F.when((F.col("kind") == ALL_KINDS.index(kind)) & (j == 0), F.lit(reliability[which])).otherwise(out)
        return out

    def em(state, _):
        scored = F.transform("seen", lambda p: F.struct(p["votes"].alias("votes"), p["n"].alias("n"), posterior(p, state).alias("q")))
        yes = total(scored, lambda p: p["n"] * p["q"])
        no = total(scored, lambda p: p["n"] * (1 - p["q"]))
        hit = F.transform(places, lambda j: given(j, 0, (total(scored, lambda p: p["n"] * p["q"] * F.get(p["votes"], j)) + 2.0) / (yes + 2.5)))
        false_hit = F.transform(places, lambda j: given(j, 1, (total(scored, lambda p: p["n"] * (1 - p["q"]) * F.get(p["votes"], j)) + 0.5) / (no + 2.5)))
        return F.struct(((yes + 1.0) / (yes + no + 2.0)).alias("prior"), hit.alias("hit"), false_hit.alias("false_hit"))

    begin = F.struct(F.lit(0.5).alias("prior"), _numbers(LABELERS, 0.8).alias("hit"), _numbers(LABELERS, 0.2).alias("false_hit"))
    known = per_kind.withColumn("em", F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), begin, em))
    taught = known.select("kind", "em", F.transform("seen", lambda p: F.struct(features(p["votes"], p["extras"]).alias("x"), p["n"].alias("n"), posterior(p, F.col("em")).alias("q"))).alias("rows"))
    everything = total(F.col("rows"), lambda p: p["n"])

    def descend(w, _):
        wrong = F.transform("rows", lambda p: F.struct(p["x"].alias("x"), (p["n"] * (p["q"] - _sigmoid(_dot(w, p["x"])))).alias("e")))
        return F.transform(w, lambda old, j: old * 0.999 + F.lit(2.0) * total(wrong, lambda p: p["e"] * F.get(p["x"], j)) / everything)

    weights = F.aggregate(F.sequence(F.lit(1), F.lit(STEPS)), _numbers(FEATURES, 0.0), descend)
    return taught.select("kind", "em.prior", "em.hit", "em.false_hit", weights.alias("weights"))


def features(votes: Column, extras: Column) -> Column:
    return F.concat(F.array(F.lit(1.0)), votes, extras)


def decided(seen: DataFrame, cut: float = CUT) -> DataFrame:
    """scanned rows + base and added: arrays of (start, kind number, end)."""
    learnt = {r["kind"]: list(r["weights"]) for r in fit(voted(seen)).select("kind", "weights").collect()}
    unknown = [-1.0] + [0.0] * (FEATURES - 1)
    weights = F.array(*[F.array(*[F.lit(float(x)) for x in learnt.get(i, unknown)]) for i in range(len(ALL_KINDS))])

    def good(s):
        return ~s.base & (_sigmoid(_dot(F.get(weights, s.kind), features(s.votes, s.extras))) >= cut)

    def short(s):
        return F.struct(s.start.alias("start"), s.kind.alias("kind"), s.end.alias("end"))

    return seen.withColumns({"base": F.sort_array(F.transform(F.filter("found", lambda s: s.base), short)), "added": F.sort_array(F.transform(F.filter("found", good), short))})


def detect(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", cut: float = CUT) -> DataFrame:
    """One row per document: doc_id, text, base and added: arrays of (start, kind number, end)."""
    return decided(stage(scanned(docs, doc_id, text, keep_text=True), "candidates"), cut).select("doc_id", "text", "base", "added")


def _listed(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in ALL_KINDS])
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s.kind), s.start.cast("string"), s.end.cast("string"))))


def digest(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_<kind> (base spans), base_sha256, spans, n_secret and n_spans (all spans, added ones too)."""
    out = decided(stage(scanned(docs, doc_id, text), "candidates"))

    def of(kind: int):
        return lambda s: s.kind == kind

    counts = [F.size(F.filter("base", of(i))).cast("long").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    more = [F.size(F.filter("added", of(len(KINDS)))).cast("long").alias("n_secret"), (F.size("base") + F.size("added")).cast("long").alias("n_spans")]
    return out.select("doc_id", *counts, F.sha2(_listed(F.col("base")), 256).alias("base_sha256"), _listed(F.sort_array(F.concat("base", "added"))).alias("spans"), *more)


def redact(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, text) with every span replaced by its kind in angle brackets; of overlapping spans the first wins."""
    names = F.array(*[F.lit(f"<{k}>") for k in ALL_KINDS])
    spans = F.sort_array(F.concat("base", "added"))
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("got"))

    def step(s, x):
        fresh = x.start >= s["at"]
        piece = F.concat(s["got"], F.substring(F.col("text"), s["at"] + 1, x.start - s["at"]), F.get(names, x.kind))
        return F.struct(F.when(fresh, x.end).otherwise(s["at"]).alias("at"), F.when(fresh, piece).otherwise(s["got"]).alias("got"))

    done = F.aggregate(spans, start, step)
    return detect(docs, doc_id, text).withColumn("done", done).select("doc_id", F.concat("done.got", F.expr("substring(text, done.at + 1)")).alias("text"))
