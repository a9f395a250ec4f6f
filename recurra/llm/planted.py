"""Planted personal data: short texts with values and look-alikes whose truth is known, drawn by rules from a seed.

Each text holds filler words, a lead that may name the value, the value, and a tail. Values are what the generators of
:mod:`recurra.llm.pii` look for beyond the base rules. Some true values carry a wrong digit behind words that name them, and
some look-alikes have the right check digits by chance.
"""

from __future__ import annotations

import random
import string

Truth = list[tuple[str, int, int]]
FILLER = "the of and report was sent over with more than half some time later der und nicht el la que pour les dans market river paper morning we they have been".split()
NAMES = ("number", "other_number", "iban", "social", "national_phone", "written_email", "secret")
#: Words that name each kind, and words that name look-alikes.
LEADS = {
    "number": ("card", "my card number is", "visa:", "credit card", "Karte", "tarjeta", "paid with mastercard", "carte bancaire", "amex"),
    "iban": ("IBAN", "iban:", "bank account", "Konto", "cuenta", "compte"),
    "social": ("SSN", "ssn:", "social security number", "her social is"),
    "national_phone": ("call", "phone:", "tel.", "fax", "you can phone"),
    "written_email": ("mail", "contact", "write to", "e-mail:", "reach me:"),
    "secret": ("token =", "api_key:", "secret =", "password=", "Authorization: Bearer", "auth token", "access key"),
}
OTHERS = {
    "number": ("order", "invoice no.", "tracking", "ISBN", "serial", "timestamp", "EAN", "ticket", "build"),
    "iban": ("serial", "part", "article", "order", "version"),
    "social": ("part no.", "order", "serial", "article", "ticket"),
    "national_phone": ("section", "order", "article", "part"),
    "written_email": ("look", "we arrived", "meet", "sold"),
    "secret": ("commit", "sha256", "md5", "checksum", "uuid", "hash", "revision", "digest:"),
}


def luhn_digit(body: str) -> str:
    total = sum(int(c) if i % 2 else (int(c) * 2 - 9 * (int(c) > 4)) for i, c in enumerate(reversed(body)))
    return str(-total % 10)


def digits(rng: random.Random, n: int) -> str:
    return str(rng.randint(1, 9)) + "".join(rng.choices(string.digits, k=n - 1))


def card(rng: random.Random, n: int, right: bool = True) -> str:
    start = rng.choice(("4", "51", "55", "2221", "6011")) if n != 15 else rng.choice(("34", "37"))
    body = start + "".join(rng.choices(string.digits, k=n - 1 - len(start)))
    last = luhn_digit(body)
    return body + (last if right else str((int(last) + rng.randint(1, 9)) % 10))


def grouped(rng: random.Random, number: str) -> str:
    mark = rng.choice(("", " ", "-"))
    if len(number) == 15:
        return mark.join((number[:4], number[4:10], number[10:]))
    return mark.join(number[i : i + 4] for i in range(0, len(number), 4))


def iban(rng: random.Random, right: bool = True) -> str:
    country, body = rng.choice(("DE", "FR", "ES", "GB", "NL", "IT")), "".join(rng.choices(string.digits, k=rng.choice((14, 18, 20))))
    if rng.random() < 0.4:
        body = "".join(rng.choices(string.ascii_uppercase, k=4)) + body[4:]
    value = lambda text: int("".join(str(int(c, 36)) for c in text))
    check = 98 - value(f"{body}{country}00") % 97
    code = f"{country}{check if right else (check + rng.randint(1, 90)) % 97 + 1:02d}{body}"
    return " ".join(code[i : i + 4] for i in range(0, len(code), 4)) if rng.random() < 0.6 else code


def word(rng: random.Random, low: int = 2, high: int = 9) -> str:
    return "".join(rng.choices(string.ascii_lowercase, k=rng.randint(low, high)))


def true_value(rng: random.Random, kind: str, named: bool) -> str:
    right = not named or rng.random() < 0.9  # a slip in the digits only where words name the value
    if kind == "number":
        return grouped(rng, card(rng, 16, right))
    if kind == "other_number":
        return grouped(rng, card(rng, rng.choice((15, 15, 15, 14, 19)), right))
    if kind == "iban":
        return iban(rng, right)
    if kind == "social":
        return f"{rng.randint(1, 665):03d}-{rng.randint(1, 99):02d}-{rng.randint(1, 9999):04d}"
    if kind == "national_phone":
        return f"({rng.randint(201, 989)}){rng.choice((' ', ''))}{rng.randint(200, 999)}-{rng.randint(0, 9999):04d}"
    if kind == "written_email":
        at, dot = rng.choice((("(at)", "(dot)"), ("[at]", "[dot]"), ("(at)", ".")))
        gap = rng.choice(("", " ")) if dot != "." else ""
        return f"{word(rng)}.{word(rng)}{gap}{at}{gap}{word(rng, 3)}{gap}{dot}{gap}{rng.choice(('org', 'com', 'de', 'net'))}"
    return rng.choice((
        lambda: "".join(rng.choices("0123456789abcdef", k=rng.choice((32, 40, 40, 64)))), lambda: "".join(rng.choices("0123456789ABCDEF", k=40)),
        lambda: "".join(rng.choices(string.ascii_letters + string.digits, k=rng.randint(24, 48))), lambda: "AKIA" + "".join(rng.choices(string.ascii_uppercase + string.digits, k=16)),
    ))()


def false_value(rng: random.Random, kind: str) -> str:
    if kind == "number":
        return grouped(rng, digits(rng, 16)) if rng.random() < 0.7 else grouped(rng, card(rng, 16))
    if kind == "other_number":
        n = rng.choice((13, 13, 14, 15, 19))
        return rng.choice((lambda: digits(rng, n), lambda: f"978{digits(rng, 10)}", lambda: f"17{digits(rng, 11)}"))()
    if kind == "iban":
        return iban(rng, False) if rng.random() < 0.5 else "".join(rng.choices(string.ascii_uppercase, k=2)) + " ".join(["%02d" % rng.randint(0, 99), *("".join(rng.choices(string.ascii_uppercase + string.digits, k=4)) for _ in range(4))])
    if kind == "social":
        return f"{rng.choice((0, 666, rng.randint(900, 999), rng.randint(1, 899))):03d}-{rng.randint(0, 99):02d}-{rng.randint(0, 9999):04d}"
    if kind == "national_phone":
        return f"({rng.randint(100, 999)}) {rng.randint(100, 999)}-{rng.randint(1000, 9999)}"
    if kind == "written_email":
        return f"{word(rng)} {rng.choice(('(at)', '[at]'))} {word(rng, 3)}. {word(rng, 3).capitalize()}"
    return rng.choice((
        lambda: "".join(rng.choices("0123456789abcdef", k=rng.choice((32, 40, 64)))), lambda: "-".join(word(rng, 4) for _ in range(5)) + "-" + word(rng, 8),
        lambda: "/" + "/".join(word(rng, 4) for _ in range(4)) + "/" + word(rng, 8), lambda: rng.choice("=-_") * rng.randint(20, 60), lambda: "_".join(word(rng, 5) for _ in range(5)),
        lambda: "-".join("".join(rng.choices("0123456789abcdef", k=k)) for k in (8, 4, 4, 4, 12)), lambda: word(rng, 20, 30),
    ))()


def one(rng: random.Random, kind: str) -> tuple[str, Truth]:
    group = "number" if kind == "other_number" else kind
    true, filler = rng.random() < 0.5, lambda: " ".join(rng.choices(FILLER, k=rng.randint(3, 9)))
    named = rng.random() < (0.6 if kind != "secret" else 0.9)
    if true:
        lead, value = rng.choice(LEADS[group]) if named else "", true_value(rng, kind, named)
    else:
        value = false_value(rng, kind)
        loose = kind in ("written_email", "secret", "number", "other_number", "iban") and rng.random() < 0.3
        lead = "" if loose and not (kind == "secret" and value.isalnum() and any(map(str.isdigit, value))) else rng.choice(OTHERS[group])
        if lead == "" and kind in ("number", "other_number", "iban"):  # unnamed look-alikes have wrong check digits
            value = grouped(rng, card(rng, 16, False)) if kind == "number" else grouped(rng, card(rng, 15, False)) if kind == "other_number" else iban(rng, False)
    quote = rng.choice(('"', "")) if kind == "secret" else ""
    head, tail = f"{filler()} {lead} {quote}" if lead else f"{filler()} {quote}", rng.choice(("", ".", " " + filler(), ", " + filler()))
    if true and kind == "number" and rng.random() < 0.25:
        tail = rng.choice((f" {rng.randint(100, 999)}", f" {rng.randint(1, 12):02d}/{rng.randint(25, 35)}")) + tail
    elif true and kind == "number" and rng.random() < 0.1:
        head += f"20{rng.randint(20, 29)}-{rng.randint(1, 12):02d}-{rng.randint(10, 28)} "
    return f"{head}{value}{quote}{tail}", [(kind, len(head), len(head) + len(value))] if true else []


def texts(samples: int, seed: int) -> list[tuple[str, Truth]]:
    """``samples`` texts of each kind with their true spans."""
    rng = random.Random(seed)
    return [one(rng, kind) for kind in NAMES for _ in range(samples)]


def matches(truth: Truth, kind: str, start: int, end: int) -> bool:
    return (kind, start, end) in truth
