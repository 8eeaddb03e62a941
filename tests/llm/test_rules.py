import hashlib
import random
import re

from setplan.llm import chat_format, license_scan, registry, url_rules


def test_url_rules(spark):
    rng = random.Random(4)
    parts = ["a.net", "net", "NET", "x.example.net", "example.com", "b.org", "org", ".net", "net.", "anet", "u@h.net:80", ""]
    paths = ["", "/", "/en/", "/en", "/en/x", "/de/1", "/fr/q", "//", "?q=1", "#f", "/en/?a#b", "/x\n/en/"]
    urls = [None, "", "no scheme", "http://", "://net/", "a://b://c.net/"] + [f"{rng.choice(['http', 'HTTPS', ''])}://{rng.choice(parts)}{rng.choice(paths)}" for _ in range(300)]
    rules = [*url_rules.RULES, ("example.net", "/", "block"), ("net", "/en/x", "allow"), ("com", "/d", "block"), ("org", "", "block")]
    pages = spark.createDataFrame([(i, u, "x", "block") for i, u in enumerate(urls)] + [(0, None, None, None)], "page_id long, url string, rule string, host string")
    got = url_rules.judge(pages, url_rules.rule_table(spark, rules)).collect()
    assert len(got) == len(urls) + 1
    for r in got:
        url = urls[r["page_id"]] or ""
        rest = url.split("://", 1)[1] if "://" in url else ""
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
        fits = [(len(h + p), len(h), v == "block", h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        best = max(fits, default=(0, 0, False, None, "allow"))
        assert (r["host"], r["path"], r["rule"], r["verdict"]) == (host, path, best[3], best[4]), url
    assert url_rules.judge(pages.where("false"), url_rules.rule_table(spark, rules)).count() == 0
    none = url_rules.judge(pages, url_rules.rule_table(spark, rules).where("false"))
    assert none.where("verdict = 'allow' and rule is null").count() == len(urls) + 1
    long = spark.createDataFrame([(1, "http://" + "a." * 5000 + "example.net/en/x"), (2, "http://" + "a." * 5000 + "example.nett/en/x")], "page_id long, url string")
    assert [r["rule"] for r in url_rules.judge(long, url_rules.rule_table(spark, url_rules.RULES)).orderBy("page_id").collect()] == ["example.net/en/", None]


def test_url_rules_are_native(spark):
    pages = spark.createDataFrame([(1, "http://a.net/")], "page_id long, url string")
    plan = url_rules.judge(pages, url_rules.rule_table(spark, url_rules.RULES))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def _words(text):
    return [w for w in re.sub(r"[^\w]+|_", " ", (text or "").lower()).split(" ") if w]


def _shingles(words):
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def test_license_scan_equals_brute_force(spark, edge, nothing):
    rng = random.Random(6)
    rows = []
    for i in range(200):
        body = [rng.choice("alpha beta gamma delta of the under license version".split()) for _ in range(rng.randint(0, 300))]
        if i % 2:
            notice = rng.choice(license_scan.TEMPLATES)[1].split()
            if i % 6 == 1:
                notice[rng.randrange(len(notice))] = "changed"
            if i % 6 == 3:  # one long insertion
                at = rng.randrange(len(notice))
                notice[at:at] = [f"n{k}" for k in range(rng.randint(1, 60))]
            at = rng.randint(0, len(body))
            body = body[:at] + notice + body[at:]
        rows.append((i, " ".join(body)))
    known = [(name, _shingles(_words(t))) for name, t in license_scan.TEMPLATES]
    found = 0
    table = license_scan.template_table(spark)
    for most in ((2000, 20_000), (2, 40)):  # in one go, and in groups of templates
        for r in license_scan.scan(spark.createDataFrame(rows, "doc_id long, text string"), table, most=most).collect():
            own = _shingles(_words(rows[r["doc_id"]][1]))
            want = sorted({name for name, t in known if len(t & own) * 100 >= 80 * len(t)})
            assert r["licenses"] == "|".join(want)
            found += bool(want)
    assert found > 50
    notice = license_scan.TEMPLATES[5][1]
    same = spark.createDataFrame([(None, notice), (1, notice), (1, notice), (1, "none"), (None, None)], "doc_id long, text string")
    got = sorted((r["doc_id"] or 0, r["licenses"]) for r in license_scan.scan(same, table).collect())
    assert got == [(0, ""), (0, "Apache-2.0"), (1, ""), (1, "Apache-2.0"), (1, "Apache-2.0")]
    assert license_scan.scan(edge, table).where("n_licenses > 0").count() == 0
    assert license_scan.scan(nothing, table).count() == 0
    assert license_scan.scan(edge, table.where("false")).count() == edge.count()


def test_license_scan_is_native(spark, edge):
    plan = license_scan.scan(edge, license_scan.template_table(spark))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


SAID = "</s>[INST] ok [/INST]"


def _expected(rows):
    turns = sorted(rows, key=lambda r: (r[1] is not None, r[1] or 0, r[2] or "", r[3] or ""))
    learned = "".join(t or "" for _, _, role, t in turns if role == "assistant")
    whole = "".join(f"{role or ''}\n{t or ''}\n" for _, _, role, t in turns)
    return len(turns), hashlib.sha256(whole.encode()).hexdigest(), len(learned), hashlib.sha256(learned.encode()).hexdigest()


def test_chat_format(spark):
    rng = random.Random(8)
    bits = ["</s>", "<s>", "[TURN]", " [/TURN]\n", "␛", "␛0", "␛1", "[", "]", "\n", "é", "ok ", "[/INST]", "漢", "2", ""]
    rows = [(-1, 0, "user", SAID), (-1, 1, "assistant", SAID), (7, 0, None, None), (7, 0, "assistant", None), (7, 0, "assistant", None), (None, 1, "user", "x"), (8, None, "as\nsistant", "y")]
    for c in range(30):
        rows += [(c + 100, k, rng.choice(["user", "assistant", "system", "[TURN] user"]), "".join(rng.choice(bits) for _ in range(rng.randint(0, 12)))) for k in range(rng.randint(1, 9))]
    rows += [(999, k, "assistant" if k % 2 else "user", f"t{k}") for k in range(25_000)]  # over several batches
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(5)
    got = {r["conv_id"]: r for r in chat_format.read_back(chat_format.format_chats(frame)).collect()}
    by = {}
    for r in rows:
        by.setdefault(r[0], []).append(r)
    assert set(got) == set(by)
    for c, mine in by.items():
        assert tuple(got[c])[1:5] == _expected(mine), c
    assert chat_format.read_back(chat_format.format_chats(frame.where("false"))).count() == 0


def test_stored_chats_read_back(spark, tmp_path):
    """Pieces are written in several files, in any order, and a conversation has many pieces and one very long turn."""
    rows = [(c, k, "assistant" if k % 2 else "user", SAID * (c + 1)) for c in (*range(12), None) for k in range(9) if c is not None] + [(None, 1, "user", "x"), (None, 0, "assistant", "é")]
    rows += [(50, k, "user" if k % 2 else "assistant", "[INST] é " * (900_000 if k == 3 else 30_000)) for k in range(30)]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    path = str(tmp_path / "chats")
    chat_format.format_chats(frame).repartition(7).write.parquet(path)
    stored = spark.read.parquet(path)
    assert stored.where("conv_id = 50").count() > 2
    got = {r["conv_id"]: r for r in chat_format.read_back(stored).collect()}
    by = {}
    for r in rows:
        by.setdefault(r[0], []).append(r)
    assert set(got) == set(by)
    for c, mine in by.items():
        assert tuple(got[c])[1:5] == _expected(mine), c


def test_escaping_is_exact():
    for t in (SAID, "␛␛1", "[TURN] a [/TURN]\n", "␛", ""):
        assert chat_format.unescape(chat_format.escape(t)) == t
        assert not any(c in chat_format.escape(t) for c in chat_format.CONTROLS)
    assert chat_format.unescape(chat_format.escape_role("a\nb")) == "a\nb"


def test_every_operator_is_registered(spark, sf):
    names = registry.queries()
    assert [n.split("_")[0] for n in names] == [f"op{i}" for i in range(1, 11)] + ["pipeline"]
