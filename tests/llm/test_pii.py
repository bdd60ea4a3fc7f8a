import hashlib
import random
import re
import time

from sigmamatch.llm.pii import BASE, KINDS, find, train

PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def brute(text):
    out = []
    for k, kind in enumerate(PLAIN):
        for m in re.finditer(PLAIN[kind], text):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and max(map(int, m[0].split("."))) > 255 or kind == "card" and not (14 <= len(d) <= 19 and luhn(d)) or kind == "phone" and not 10 <= len(d) <= 15:
                continue
            out.append((m.start(), k, m.end(), kind))
    return sorted(out)


def texts():
    rng = random.Random(8)
    parts = ["a.b@c.de", "x@y", "@", ".com", "_", "%", "é", "😀", "1.2.3.4", "256.1.1.1", "0010.2.003.4", ".", "5.6", "4111 1111 1111 1111", "4111-1111-1111-1112", "+49 (30) 1234-5678", "+1", "+", "555", "-", " ", "  ", "\n", "(", ")", "12", "78-05", "word", "+44.20.7946.0958 "]
    out = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 16))) for _ in range(1500)]
    return out + ["9" * 20_000, "a" * 50_000, "1." * 5_000, "a.b@" + "x." * 9_000 + "de", "+1" + " " * 20_000]


def test_base_spans_agree_with_plain_patterns(spark):
    rows = list(enumerate(texts()))
    for r in find(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        want = brute(rows[r.doc_id][1])
        line = ",".join(f"{kind}:{a}:{b}" for a, _, b, kind in want)
        assert [r[f"n_{k}"] for k in BASE] == [sum(x[3] == k for x in want) for k in BASE], rows[r.doc_id]
        assert r.base_sha256 == hashlib.sha256(line.encode()).hexdigest(), (rows[r.doc_id], r.spans, line)


def test_labelers_are_weighed_and_spans_added(spark):
    rows = [(i, f"call me, phone ({200 + i}) 555-01{i % 90 + 10} or mail u{i}@site{i}.com") for i in range(60)]
    rows += [(100 + i, f"bank account iban DE89 3704 0044 0532 0130 {i:02d}") for i in range(30)]
    rows += [(200, None), (201, ""), (201, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as c", "2 as spans")
    model = train(df)
    assert all(r["hit"] > r["alarm"] for r in model["rates"].values())
    out = {r.doc_id: r for r in find(df).collect()}
    assert {k for _, k in model["rates"]} == {KINDS.index(k) for k in ("email", "local_phone", "iban")}
    assert "local_phone" in out[3].spans and "email" in out[3].spans and "iban" in out[105].spans
    assert out[200].spans == "" and out[200].n_email == 0
    assert find(df.limit(0)).count() == 0


def test_recall_of_added_spans(spark):
    """Planted kinds that the base doesn't have, among text that looks a little like them."""
    rng, rows, want = random.Random(2), [], {}
    shapes = {
        "name": lambda: f"Dr. {rng.choice(['Anna', 'Peter', 'Lucía', 'Jean'])} {rng.choice(['Smith', 'Weber', 'Ruiz'])}",
        "address": lambda: rng.choice([f"{rng.randint(1, 999)} Old Mill Road", f"Hauptstraße {rng.randint(1, 99)}", f"Calle Mayor, {rng.randint(1, 99)}"]),
        "national_id": lambda: f"{rng.randint(100, 600)}-{rng.randint(10, 99)}-{rng.randint(1000, 9999)}",
        "iban": lambda: f"DE{rng.randint(10, 99)} 3704 0044 0532 0130 {rng.randint(10, 99)}",
        "local_phone": lambda: f"({rng.randint(200, 899)}) 555-{rng.randint(1000, 9999)}",
    }
    said = {"name": "signed by", "address": "my address is", "national_id": "social security", "iban": "bank account", "local_phone": "phone"}
    for i in range(400):
        kind = rng.choice(list(shapes))
        head, span = f"some words {said[kind] if i % 3 else 'and'} ", shapes[kind]()
        rows.append((i, head + span + rng.choice([". More words", ", and more", ""])))
        want[i] = f"{kind}:{len(head)}:{len(head) + len(span)}"
    got = {r.doc_id: r.spans.split(",") for r in find(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sum(want[i] in got[i] for i in want) >= 0.9 * len(want)
    assert sum(len(x) for x in got.values()) <= 1.1 * len(want)


def test_long_texts_take_linear_time(spark):
    rng = random.Random(1)
    numbers = " ".join("%016d," % rng.randrange(10**16) for _ in range(60_000))  # 1 MB
    wide = "".join("Dr. Anna Smith 123-45-6789 a@b.de " for _ in range(20_000))
    df = spark.createDataFrame([(1, numbers), (2, wide), (3, "+1 (017) 555-7713\ufffe\uffff a@b.com")], "doc_id long, text string")
    find(df.where("doc_id = 3"), train(df)).collect()
    model, began = train(df), time.time()
    out = {r.doc_id: r for r in find(df, model).collect()}
    assert time.time() - began < 10
    assert out[1].n_card == sum(luhn(n.strip(",")) for n in numbers.split()) and out[2].n_email == 20_000
    assert out[3].spans == "phone:0:17,email:20:27"


def test_no_python_workers(spark):
    df = spark.createDataFrame([(1, "a@b.de")], "doc_id long, text string")
    plan = find(df, train(df))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
