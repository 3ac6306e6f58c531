import hashlib
import random
import re

import numpy as np

from corespan.llm import private as P

PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(digits):
    values = [int(c) for c in digits]
    for i in range(len(values) - 2, -1, -2):
        values[i] = sum(map(int, str(values[i] * 2)))
    return sum(values) % 10 == 0


def plain(text):
    out = []
    for kind, pattern in PLAIN.items():
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m.group())
            good = {
                "email": True,
                "ip": kind == "ip" and all(int(p) <= 255 for p in m.group().split(".")) if kind == "ip" else True,
                "card": 16 <= len(digits) <= 19 and luhn(digits),
                "phone": 8 <= len(digits) <= 15,
            }[kind]
            if good:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return ",".join(out)


def test_base_spans_against_plain_patterns():
    rng = random.Random(1)
    alphabet = list("ab1.@-+ ()9") + ["255", "1.2", "a@b.c", "+1 ", "4111111111111111", "é"]
    for _ in range(4000):
        text = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40)))
        assert P.told(P.base_spans(text)) == plain(text), text


def test_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    got = P.find(docs).collect()
    assert len(got) == len(texts)
    for r in got:
        base = plain(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(base.encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [len(re.findall(k, base)) for k in P.BASE_KINDS]
        assert set(filter(None, base.split(","))) <= set(r.spans.split(","))
    secrets = {k for k, t in texts.items() if re.search(r"token = \"[0-9a-f]{40}\"", t)}
    assert secrets and {r.doc_id for r in got if "secret" in r.spans} >= secrets


def test_odd_rows(spark):
    schema = "doc_id bigint, text string, spans string, n_chars bigint"
    rows = [(1, None, "x", 0), (2, "", "x", 0), (None, "a@b.co", "x", 6), (4, "x" * 300_000 + "@", "x", 0), (5, "1" * 100_000, "x", 0), (6, "9999999.1.1.1 +1 (017) 555-7713", "x", 31), (6, "9999999.1.1.1 +1 (017) 555-7713", "x", 31)]
    docs = spark.createDataFrame(rows, schema)
    got = P.find(docs).collect()
    assert len(got) == len(rows) and [r.spans for r in got if r.doc_id == 6] == ["phone:14:31"] * 2
    assert P.find(docs.where("false")).count() == 0
    masked = {r.doc_id: r for r in P.mask(docs).collect()}
    assert masked[None].text == "<EMAIL>" and masked[None].n_chars == 7 and masked[1].text is None
    assert masked[6].text == "9999999.1.1.1 <PHONE>" and P.mask(docs).columns == docs.columns


def test_expectation_maximisation_finds_the_reliable_labelers():
    rng = np.random.default_rng(0)
    truth = rng.random(20_000) < 0.3
    accuracy = (0.95, 0.9, 0.85, 0.55)
    votes = np.stack([np.where(rng.random(len(truth)) < 0.2, 0, np.where((rng.random(len(truth)) < a) == truth, 1, 2)) for a in accuracy], 1)
    posterior, rates, prior = P.estimate(votes, np.ones(len(votes)))
    assert abs(prior - 0.3) < 0.03 and ((posterior > 0.5) == truth).mean() > 0.95
    told = [rates[1, i, 1] / rates[1, i, 1:].sum() for i in range(4)]
    assert told[0] > told[1] > told[2] > told[3]


def sentences(seed=3, n=600):
    """Texts with one span each: private ones of every added kind, and look-alikes."""
    rng = random.Random(seed)
    pick, digits = rng.choice, lambda k: "".join(rng.choice("0123456789") for _ in range(k))
    hexed = lambda k: digits(4) + "".join(rng.choice("0123456789abcdef") for _ in range(k - 4))
    private = {
        "secret": lambda: (pick(["password=", "token = \"", "api key: "]), hexed(pick([18, 40]))),
        "key": lambda: ("use ", "AKIA" + digits(4) + "".join(pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567") for _ in range(12))),
        "national_id": lambda: (pick(["my ssn is ", "social security ", ""]), f"{rng.randint(100, 600)}-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}"),
        "birth_date": lambda: (pick(["born on ", "date of birth ", "geboren am "]), f"{rng.randint(1, 28)}.{rng.randint(1, 12)}.{rng.randint(1930, 2005)}"),
        "address": lambda: ("lives at ", pick([f"{rng.randint(1, 999)} Oak Hill Road", f"{rng.randint(1, 99)}, rue de Lyon", f"Gartenstraße {rng.randint(1, 99)}"])),
        "name": lambda: (pick(["contact ", "Dear ", "signed "]), pick(["Maria Lopez", "Mr. John Smith", "Frau Anna Weber", "Pierre Dupont"])),
    }
    public = {
        "commit": lambda: (pick(["commit ", "sha ", "revision "]), hexed(40)),
        "build": lambda: (pick(["build ", "version "]), "v" + digits(5) + "x" * 12),
        "date": lambda: (pick(["published on ", "the fair of ", "updated "]), f"{rng.randint(1, 28)}.{rng.randint(1, 12)}.{rng.randint(1990, 2024)}"),
        "number": lambda: (pick(["isbn ", "id "]), "9" + digits(16)),
        "code": lambda: ("code ", f"000-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}"),
        "place": lambda: ("visit ", pick(["Grand Canyon", "New York City", "Black Forest"])),
    }
    out = []
    for i in range(n):
        kinds = private if i % 2 else public
        lead, span = kinds[pick(list(kinds))]()
        head = " ".join(pick(["apple", "river", "sand", "light", "wood"]) for _ in range(6)) + ". "
        out.append((head + lead + span + " and so on", (len(head + lead), len(head + lead + span)), bool(i % 2)))
    return out


def test_precision_and_recall_of_added_kinds(spark):
    rows = sentences()
    docs = spark.createDataFrame([(i, t) for i, (t, _, _) in enumerate(rows)], "doc_id bigint, text string")
    right = told = wanted = 0
    for r in P.find(docs).collect():
        _, (a, b), is_private = rows[r.doc_id]
        spans = [x.split(":") for x in r.spans.split(",") if x]
        told += len(spans)
        wanted += is_private
        right += is_private and any(int(x) < b and a < int(y) for _, x, y in spans)
    print("precision", right / told, "recall", right / wanted)
    assert right / told >= 0.95 and right / wanted >= 0.95
