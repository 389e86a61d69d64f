"""Surrogates for personal data; DataFrame functions only.

Detected: e-mail addresses, IPv4 addresses, phone numbers with ``+``, numbers of
13 to 19 digits (cards, accounts), social security numbers, phone numbers of ten
digits without ``+``, IPv6 addresses, quoted hexadecimal secrets, keys with a
known prefix and values with a digit after password, secret, token or key and a
sign, and names (a known given name before a capitalised word). Each is
replaced by a surrogate of its own type and format, drawn with a key:

* digits (cards, phones after ``+`` and the first digit, security numbers) by a
  keyed Feistel permutation of numbers of that length, so different numbers stay
  different; separators stay; a valid Luhn digit stays valid, an invalid one
  invalid;
* IPv4 by a keyed permutation of all addresses;
* IPv6 addresses and keys, sign by sign, by keyed hashes;
* e-mail addresses, secrets and names by keyed hashes: letters for letters of
  the script, given names of the same gender and script, hexadecimal of the same
  length and case.

The same entity gets the same surrogate everywhere (coreference; e-mail
addresses and secrets whatever their case). Hash-made surrogates are checked
over the corpus: where two entities meet in one surrogate, or a surrogate is
another's original, all but the first are drawn again until none collide.

A null text stays null; texts without entities stay as they are. Ids may repeat
or be null: texts are rewritten in place, row by row. An empty table gives an
empty result; other columns are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .exchange import saved, small

#: Given names by script and gender.
NAMES = {
    "lf": "Alice Amelia Anna Barbara Carla Carmen Caroline Charlotte Clara Diana Elena Elizabeth Emily Emma Eva Hannah Helena Irene Isabel Jane Jessica Julia Karen Laura Linda Louise Lucia Margaret Maria Martha Mary Monica Nancy Olivia Patricia Paula Rachel Sandra Sarah Sofia Sophie Susan Teresa Victoria".split(),
    "lm": "Adam Alexander Andrew Anthony Benjamin Carlos Charles Christopher Daniel David Edward Eric Felix Francis Frank George Hans Henry Hugo Jack Jacob James John Jonas Joseph Karl Klaus Lucas Luis Marco Mark Martin Matthew Michael Miguel Oliver Oscar Paul Pedro Peter Philip Richard Robert Samuel Simon Stefan Stephen Thomas Victor Walter William".split(),
    "cf": "Анна Вера Галина Дарья Елена Ирина Ксения Людмила Марина Мария Наталья Ольга Полина Светлана Татьяна Юлия".split(),
    "cm": "Александр Алексей Андрей Борис Виктор Владимир Дмитрий Евгений Иван Игорь Максим Михаил Николай Олег Павел Сергей".split(),
}
SYLLABLES = {"l": "bar cor dal den fel gar han hol kel lan mar mon nor per ral san sel ter tol ver wal wes win yar".split(), "c": "бар вол гор дан зел кар лав мир нов пол рад сав тол фед чер яр".split()}

_GIVEN = "|".join(n for names in NAMES.values() for n in names)
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]{1,64}+@[A-Za-z0-9\-]{1,63}(?:\.[A-Za-z0-9\-]{1,63})+",
    "phone": r"\+[0-9]{1,3}[ .\-]?(?:\([0-9]{1,4}\)|[0-9]{1,4})(?:[ .\-]?[0-9]{2,4}){2,4}(?![0-9])",
    "national": r"(?<![0-9+(.\-])(?:\([2-9][0-9]{2}\) ?[0-9]{3}[ .\-][0-9]{4}|[2-9][0-9]{2}[.\-][0-9]{3}[.\-][0-9]{4})(?![0-9]|[.\-][0-9])",
    "ssn": r"(?<![0-9\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-])",
    "ip": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])",
    "ip6": r"(?<![0-9A-Za-z:.])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?=[0-9A-Fa-f:]{0,40}[0-9])(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![0-9A-Za-z:])",
    "number": r"(?<![0-9])[0-9](?:[ \-]?[0-9]){12,18}(?![0-9])",
    "secret": r"""(?<=["'])[0-9A-Fa-f]{24,128}(?=["'])""",
    "key": r"(?<![A-Za-z0-9])(?:AKIA[0-9A-Z]{16}|gh[opsu]_[A-Za-z0-9]{36,196}|[rs]k_(?:live|test)_[A-Za-z0-9]{16,128}|sk-[A-Za-z0-9_\-]{20,200}|xox[abprs]-[A-Za-z0-9\-]{10,200})(?![A-Za-z0-9])|(?i:(?<=(?:password|passwd|secret|token|api_key|apikey|access_key)[\"']?[ ]{0,2}[:=][ ]{0,2}[\"']?))(?=[^\s\"'<>,;]{0,199}[0-9])[^\s\"'<>,;]{8,200}",
    "name": rf"(?<![\p{{L}}])(?=[A-ZА-Я]\p{{Ll}}{{1,20}} \p{{Lu}})(?:{_GIVEN}) \p{{Lu}}[\p{{L}}'’\-]{{1,40}}",
}
#: What of a key stays.
PREFIX = r"^(?:AKIA|gh[opsu]_|[rs]k_(?:live|test)_|sk-|xox[abprs]-)"
PATTERN = "|".join(PATTERNS.values())
#: Types whose surrogates come from a permutation, so never collide.
PERMUTED = ("phone", "national", "ssn", "ip", "number")


def number_of(bits: int, *parts) -> Column:
    """Keyed non-negative number below 2**bits (at most 52)."""
    text = F.concat_ws("|", *[p if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.sha2(text, 256), 1, 13), 16, 10).cast("long") % F.lit(1 << bits)


def pick(values: list[str], n: Column) -> Column:
    return F.element_at(F.array(*[F.lit(v) for v in values]), (n % len(values) + 1).cast("int"))


class Surrogates:
    def __init__(self, key: str = "surrogate-key", rounds: int = 8):
        self.key, self.rounds = key, rounds

    # -- permutations ----------------------------------------------------
    def _feistel(self, tag: str, left: Column, right: Column, mod_left: Column, mod_right: Column) -> Column:
        """Keyed permutation of pairs (left < mod_left, right < mod_right), as a struct (l, r)."""
        first = F.struct(left.cast("long").alias("l"), right.cast("long").alias("r"))

        def turn(s: Column, i: Column) -> Column:
            even = i % 2 == 0
            other = F.when(even, s["r"]).otherwise(s["l"])
            add = number_of(52, self.key, tag, mod_left, mod_right, i, other)
            return F.struct(F.when(even, (s["l"] + add) % mod_left).otherwise(s["l"]).cast("long").alias("l"), F.when(even, s["r"]).otherwise((s["r"] + add) % mod_right).cast("long").alias("r"))

        return F.aggregate(F.sequence(F.lit(0), F.lit(self.rounds - 1)), first, turn)

    def digits(self, tag: str, digits: Column) -> Column:
        """Keyed permutation of digit strings of each length from 2 to 36."""
        n = F.length(digits)
        a = F.floor(n / 2).cast("int")
        b = n - a
        power = lambda k: F.element_at(F.array(*[F.lit(10**i) for i in range(19)]), (k + 1).cast("int"))
        out = self._feistel(tag, F.substring(digits, F.lit(1), a), F.substring(digits, a + 1, b), power(a), power(b))
        # bind the pair once: a transform over one element
        return F.element_at(F.transform(F.array(out), lambda s: F.concat(F.lpad(s["l"].cast("string"), a, "0"), F.lpad(s["r"].cast("string"), b, "0"))), 1)

    @staticmethod
    def into(template: Column, digits: Column) -> Column:
        """``template`` with its digits replaced, in order, by those of ``digits``."""
        chars = F.split(template, "")
        place = lambda i: F.length(F.regexp_replace(F.substring(template, F.lit(1), i + 1), "[^0-9]", ""))
        return F.array_join(F.transform(chars, lambda c, i: F.when(c.rlike("^[0-9]$"), F.substring(digits, place(i), F.lit(1))).otherwise(c)), "")

    @staticmethod
    def luhn(digits: Column) -> Column:
        """The digit that makes ``digits`` and it pass the Luhn check."""
        n = F.length(digits)
        total = F.aggregate(
            F.sequence(F.lit(1), n), F.lit(0),
            lambda s, i: s + F.element_at(F.transform(F.array(F.substring(digits, i, F.lit(1)).cast("int")), lambda d: F.when((n - i) % 2 == 1, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))), 1),
        )
        return (10 - total % 10) % 10

    def _number(self, v: Column) -> Column:
        plain = F.regexp_replace(v, "[^0-9]", "")
        body = F.substring(plain, F.lit(1), F.length(plain) - 1)
        off = (F.substring(plain, -1, 1).cast("int") - self.luhn(body) + 10) % 10
        new = F.array(self.digits("number", body))
        return F.element_at(F.transform(new, lambda b: self.into(v, F.concat(b, ((self.luhn(b) + off) % 10).cast("string")))), 1)

    def _phone(self, v: Column) -> Column:
        plain = F.regexp_replace(v, "[^0-9]", "")
        return self.into(v, F.concat(F.substring(plain, 1, 1), self.digits("phone", F.substring(plain, F.lit(2), F.length(plain)))))

    def _ip(self, v: Column) -> Column:
        p = F.split(v, r"\.")
        part = lambda i: F.element_at(p, i).cast("long")
        out = self._feistel("ip", part(1) * 256 + part(2), part(3) * 256 + part(4), F.lit(65536), F.lit(65536))
        return F.element_at(F.transform(F.array(out), lambda s: F.concat_ws(".", F.floor(s["l"] / 256), s["l"] % 256, F.floor(s["r"] / 256), s["r"] % 256)), 1)

    # -- keyed hashes ----------------------------------------------------
    def _email(self, v: Column, attempt: Column) -> Column:
        low = F.lower(v)
        n = lambda tag, bits: number_of(bits, self.key, "email", tag, attempt, low)
        local = F.concat(pick(SYLLABLES["l"], n("a", 40)), pick(SYLLABLES["l"], n("b", 40)), pick(SYLLABLES["l"], n("c", 40)), pick(SYLLABLES["l"], n("d", 40)), F.lit("."), F.lpad((n("e", 50) % 1_000_000_000).cast("string"), 9, "0"))
        made = F.concat(local, F.lit("@mail"), (n("f", 40) % 10).cast("string"), F.lit(".example.org"))
        return F.when(v.rlike("[A-Z]") & ~v.rlike("[a-z]"), F.upper(made)).otherwise(made)

    def _secret(self, v: Column, attempt: Column) -> Column:
        text = lambda i: F.sha2(F.concat_ws("|", F.lit(self.key), F.lit("secret"), F.lit(i), attempt.cast("string"), F.lower(v)), 256)
        made = F.substring(F.concat(text("0"), text("1")), F.lit(1), F.length(v))
        return F.when(v.rlike("[A-F]") & ~v.rlike("[a-f]"), F.upper(made)).otherwise(made)

    def _signs(self, v: Column, kind: str, attempt: Column) -> Column:
        """Each digit, lower and upper letter by one of its sort (hexadecimal by hexadecimal in addresses); at most 200 signs; a known prefix stays."""
        text = lambda i: F.sha2(F.concat_ws("|", F.lit(self.key), F.lit(kind), F.lit(i), attempt.cast("string"), v), 256)
        # one element, so the hash is bound once
        made = F.transform(F.array(F.concat(*[text(str(i)) for i in range(4)])), lambda h: F.array_join(F.transform(F.split(v, ""), lambda c, i: self._sign(c, F.substring(h, i + 1, F.lit(1)), kind, i, F.length(F.regexp_extract(v, PREFIX, 0)))), ""))
        return F.element_at(made, 1)

    @staticmethod
    def _sign(c: Column, nibble: Column, kind: str, i: Column, kept: Column) -> Column:
        if kind == "ip6":
            return F.when(c == ":", c).when(c.rlike("[A-F]"), F.upper(nibble)).otherwise(nibble)
        n = F.conv(nibble, 16, 10).cast("int")
        letter = F.substring(F.lit("abcdefghijkmnprs"), n + 1, F.lit(1))
        return F.when(i < kept, c).when(c.rlike("[0-9]"), (n % 10).cast("string")).when(c.rlike("[a-z]"), letter).when(c.rlike("[A-Z]"), F.upper(letter)).otherwise(c)

    def _name(self, v: Column, attempt: Column) -> Column:
        given = F.substring_index(v, " ", 1)
        n = lambda tag: number_of(40, self.key, "name", tag, attempt, v)
        made = F.lit(None).cast("string")
        for kind, names in NAMES.items():
            parts = SYLLABLES[kind[0]]
            family = F.initcap(F.concat(*[pick(parts, n(i)) for i in range(4)]))
            made = F.when(given.isin(*names), F.concat_ws(" ", pick(names, n("g")), family)).otherwise(made)
        return made

    @staticmethod
    def kind(v: Column) -> Column:
        out = F.lit("name")
        for name in reversed([k for k in PATTERNS if k != "name"]):
            # the lookarounds hold where the entity was found; here the entity stands alone
            alone = {"secret": r"[0-9A-Fa-f]{24,128}", "key": r"[^\s]{8,200}"}.get(name, PATTERNS[name])
            out = F.when(v.rlike(f"^(?:{alone})$"), F.lit(name)).otherwise(out)
        return out

    def surrogate(self, v: Column, kind: Column, attempt: Column) -> Column:
        return (
            F.when(kind == "email", self._email(v, attempt)).when(kind.isin("phone", "national"), self._phone(v)).when(kind == "ip6", self._signs(v, "ip6", attempt)).when(kind == "key", self._signs(v, "key", attempt)).when(kind == "ip", self._ip(v))
            .when(kind == "number", self._number(v)).when(kind == "ssn", self.into(v, self.digits("ssn", F.regexp_replace(v, "[^0-9]", ""))))
            .when(kind == "secret", self._secret(v, attempt)).otherwise(self._name(v, attempt))
        )

    # -- the corpus ------------------------------------------------------
    @staticmethod
    def found(text: Column) -> Column:
        none = F.array().cast("array<string>")
        likely = text.rlike(r"""[0-9@]|["'][A-Fa-f]{24}|AKIA|gh[opsu]_|[rs]k_|sk-|xox|(?<!\p{L})[A-ZА-Я]\p{Ll}{1,20} \p{Lu}""")
        return F.when(likely, F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))).otherwise(none)

    @staticmethod
    def same(v: Column, kind: Column) -> Column:
        """What makes two mentions one entity: case does not matter for addresses and secrets."""
        return F.when(kind.isin("email", "secret"), F.lower(v)).otherwise(v)

    def attempts(self, entities: DataFrame) -> DataFrame:
        """(entity, attempt) of the few hash-made surrogates that must be drawn again; ``entities`` holds (entity, kind), distinct."""
        hashed = saved(entities.where(~F.col("kind").isin(*PERMUTED)).withColumn("attempt", F.lit(0)))
        again = hashed.where("false")
        pending = hashed
        while True:
            drawn = pending.withColumn("s", F.lower(self.surrogate(F.col("entity"), F.col("kind"), F.col("attempt"))))
            order = Window.partitionBy("s").orderBy("attempt", "entity")
            clash = drawn.withColumn("turn", F.row_number().over(order)).join(hashed.select(F.lower("entity").alias("s"), F.lit(True).alias("own")).distinct(), "s", "left")
            bad = saved(clash.where((F.col("turn") > 1) | F.col("own")).select("entity", "kind", (F.col("attempt") + 1).alias("attempt")))
            if not bad.count():
                return again.select("entity", "attempt")
            names = bad.select("entity")
            again = saved(again.join(small(names), "entity", "left_anti").unionByName(bad))
            pending = saved(hashed.join(small(again.select("entity")), "entity", "left_anti").unionByName(again))

    def apply(self, docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", counts: bool = True) -> DataFrame:
        """``docs`` with surrogates in ``text_col``; adds ``pii_counts``, the mentions of each kind, if asked."""
        text = F.col(text_col).cast("string")
        mentions = docs.select(F.explode(self.found(text)).alias("v"))
        mentions = mentions.groupBy("v").agg(F.lit(1).alias("one")).withColumn("kind", self.kind(F.col("v")))
        entities = mentions.select(self.same(F.col("v"), F.col("kind")).alias("entity"), "kind").distinct()
        again = self.attempts(entities)
        n_again = again.count()
        rows = docs.withColumn("__found", self.found(text))
        if n_again:
            # documents with a redrawn entity carry its attempts
            wanted = docs.select(F.col(id_col).alias("__id"), F.explode(self.found(text)).alias("v")).withColumn("entity", self.same(F.col("v"), self.kind(F.col("v"))))
            maps = wanted.join(small(again, n_again), "entity").select("__id", "entity", "attempt").distinct()
            maps = maps.groupBy("__id").agg(F.map_from_entries(F.collect_list(F.struct("entity", "attempt"))).alias("__again"))
            rows = rows.join(small(saved(maps)), F.col(id_col).eqNullSafe(F.col("__id")), "left").drop("__id")
        kinds = F.transform("__found", self.kind)
        rows = rows.withColumn("__kinds", kinds)
        attempt = (lambda v, k: F.coalesce(F.element_at("__again", self.same(v, k)), F.lit(0))) if n_again else (lambda v, k: F.lit(0))
        made = F.zip_with("__found", "__kinds", lambda v, k: self.surrogate(v, k, attempt(v, k)))
        parts = F.split(text, PATTERN, -1)
        whole = F.array_join(F.flatten(F.zip_with(parts, made, lambda p, s: F.array(p, F.coalesce(s, F.lit(""))))), "")
        rows = rows.withColumn("__new", F.when(F.size("__found") > 0, whole).otherwise(text))
        count = lambda kind: F.size(F.filter("__kinds", lambda k: k == kind)).alias(f"n_{kind}")
        other = [c for c in docs.columns]
        return rows.select(*[F.col("__new").alias(c) if c == text_col else F.col(c) for c in other], *([F.struct(*[count(k) for k in PATTERNS]).alias("pii_counts")] if counts else []))
