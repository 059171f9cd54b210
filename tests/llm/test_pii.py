"""Base spans against plain regular expressions; odd rows."""

import hashlib
import random
import re

from gramlens.llm.pii import BASE_KINDS, _luhn, find_personal_data, find_spans, redact

BASE = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def plain(text):
    out = []
    for kind, pattern in BASE.items():
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": all(int(p) <= 255 for p in m.group().split(".")) if kind == "ip" else True,
                  "card": 12 <= len(digits) <= 19 and _luhn(digits), "phone": 9 <= len(digits) <= 15}[kind]
            if ok:
                out.append((m.start(), m.end(), kind))
    return sorted(out, key=lambda s: (s[0], BASE_KINDS.index(s[2])))


def base(text):
    return [s for s in find_spans(text) if s[2] in BASE_KINDS]


def test_base_equals_regular_expressions_on_random_texts():
    rng = random.Random(5)
    for _ in range(6000):
        text = "".join(rng.choice(["@", ".", "+", "-", " ", "1", "25", "255", "4", "a", "b.c", "é", "(", ")", "%", "_", "4111 1111 1111 1111", "+44 20 7946 0958"]) for _ in range(rng.randrange(30)))
        assert base(text) == plain(text), text


def test_long_texts_take_linear_time():
    for text in ("1" * 300_000, "a" * 300_000 + "@", "1." * 200_000, "+1" * 200_000, "@" * 300_000):
        find_spans(text)


def test_added_kinds():
    found = {s[2] for s in find_spans('see https://a.example/x?y=1, token = "24be64439e3e49cf" IBAN GB82 WEST 1234 5698 7654 32')}
    assert {"url", "secret", "iban"} <= found
    assert redact("to a@b.co now") == "to <email> now"


def test_rows(spark, sf):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (3, "é a@b.co", "y"), (3, "é a@b.co", "y"), (None, "1.2.3.4", None)], "doc_id long, text string, spans string")
    rows = find_personal_data(docs).collect()
    assert sorted((r.doc_id or 0, r.n_email, r.n_ip, r.spans) for r in rows) == [(0, 0, 1, "ip:0:7"), (1, 0, 0, ""), (2, 0, 0, ""), (3, 1, 0, "email:2:8"), (3, 1, 0, "email:2:8")]
    assert find_personal_data(docs.limit(0)).count() == 0
    table = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r.doc_id: r.base_sha256 for r in find_personal_data(table).collect()}
    for r in table.collect():
        assert got[r.doc_id] == hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, b, k in plain(r.text)).encode()).hexdigest()


def test_accounts_far_from_their_cue_before_capitals_and_several():
    gb, de, no = "GB82 WEST 1234 5698 7654 32", "DE89 3704 0044 0532 0130 00", "NO93 8601 1117 947"
    accounts = lambda t: [t[a:b] for a, b, k in find_spans(t) if k == "iban"]
    assert accounts(f"account of the beneficiary at the bank named below, payable in euros: {gb} soon") == [gb]
    assert accounts("iban " + "word " * 5000 + gb) == [gb]
    assert accounts(f"IBAN {de} BIC COBADEFF") == [de] and accounts(f"IBAN {no} OSLO") == [no]
    assert accounts(f"accounts {gb}, {de} and\n{no}") == [gb, de, no]
    assert accounts(f"account: customer1 has {gb}") == [gb] and accounts(f"account IBAN: {de.replace(' ', '')}") == [de.replace(" ", "")]
    assert accounts(f"IBAN {gb[:-1]}3 X {de[:-1]}1") == [] and accounts(gb) == []
    for text in ("account GB82" + " WEST" * 50_000, "IBAN" * 50_000, "account " + "AB12" * 50_000, "token=" * 50_000):
        find_spans(text)


def test_cues_in_any_case_and_made_secrets():
    said = lambda t: [(t[a:b], k) for a, b, k in find_spans(t)]
    for cue in ("Api_Key", "API-KEY", "api key", "aPiKeY", "PassWord", "ACCESS-Key"):
        assert said(f"{cue}=x9Kq2LmZ now") == [("x9Kq2LmZ", "secret")], cue
    assert said("HTTPS://a.example/x and Http://b.example") == [("HTTPS://a.example/x", "url"), ("Http://b.example", "url")]
    assert said("password: otherwise") == [] and said("Token: Reasonable") == []
    assert said("İ token=abc12345") == [("abc12345", "secret")] and said("Account: GB82WEST12345698765432") == [("GB82WEST12345698765432", "iban")]
