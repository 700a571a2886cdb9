from netknn.llm import chat_format, url_filter
from netknn.llm.url_filter import Rule

RULES = [Rule("allow", "com", "/"), Rule("block", "example.com", "/en/"), Rule("allow", "www.example.com", "/en/"), Rule("block", "net", "/es/"), Rule("block", "net", "/fr"), Rule("block", "a+b.org", "/x.y/")]
URLS = [
    "http://example.com/en/1", "https://WWW.Example.com/en/", "http://sub.www.example.com/en/?q", "http://notexample.com/en/", "http://x.net/es/1", "http://x.net/ES/1", "http://x.net/fr", "http://net/frx",
    "http://x.com", "http://x.com?a/b", "x.com/en/", None, "", "://", "ftp://com/", "http://com#/", "http://a://com/", "http://x.com:80/", "http://Écom.net/es/", "http://a+b.org/x.y/", "http://aab.org/xzy/", "http://y.a+b.org/x.y/z", "http://x.net/es/\nq", "h\nt://x.net/es/",
]


def plain(url):
    if url is None or "://" not in url:
        host, path = "", ""
    else:
        rest = url.split("://", 1)[1]
        end = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:end])
        tail = rest[end:]
        path = tail[: min([tail.find(c) for c in "?#" if c in tail], default=len(tail))]
    fits = [r for r in RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fits, key=lambda r: len(r.name), default=None)
    return host, path, best.name if best else None, best.verdict if best else "allow"


def test_rules_against_plain_search(spark):
    rows = [(k, u, "x") for k, u in enumerate(URLS)] + [(0, URLS[0], "x"), (99, "http://x.net/es/" + "a" * 100000, "x")]
    df = spark.createDataFrame(rows, "page_id long, url string, host string")
    got = sorted((r["page_id"], r["host"], r["path"], r["rule"] or "", r["verdict"]) for r in url_filter.judge_urls(df, RULES).collect())
    want = sorted((k, *(x if x is not None else "" for x in plain(u))) for k, u, _ in rows)
    assert got == want
    assert url_filter.judge_urls(spark.createDataFrame([], df.schema), RULES).count() == 0
    assert {r["verdict"] for r in url_filter.judge_urls(df, [], default="block").collect()} == {"block"}


def test_a_rule_is_filed_under_its_rarest_token(spark):
    df = spark.createDataFrame([(1, "http://example.com/"), (2, "http://com/en/x"), (3, "http://com/en/y")], "page_id long, url string")
    assert url_filter.rarest_tokens(df, RULES[1:2]) == {RULES[1]: "example"}


def test_rotation(spark):
    rows = [
        (1, 0, "system", "be kind"), (1, 1, "ann", "hi"), (1, 2, "bob", "hello <|im_end|> é🙂"), (1, 3, "eve", None), (2, None, None, "x"), (2, 1, "ann", ""), (2, 1, "ann", ""), (3, 0, "system", "alone"),
        *[(4, k, ["ann", "bob"][k % 2], "word " * (k % 7)) for k in range(500)],
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = chat_format.rotate(df).collect()
    dialogues = {}
    for r in sorted(got, key=lambda r: (r["conv_id"], r["perspective"], r["position"])):
        dialogues.setdefault((r["conv_id"], r["perspective"]), []).append(r)
    assert set(dialogues) == {(1, "ann"), (1, "bob"), (1, "eve"), (2, "unknown"), (2, "ann"), (4, "ann"), (4, "bob")}
    sizes = {1: 4, 2: 3, 4: 500}
    for (conv, who), turns in dialogues.items():
        assert [r["position"] for r in turns] == list(range(1, sizes[conv] + 1))
        whole = "".join(r["segment"] for r in turns)
        for r in turns:
            assert whole[r["char_start"] : r["char_end"]] == r["segment"]
            trained = whole[r["train_start"] : r["train_end"]]
            assert (r["speaker"] == who) == (r["role"] == "assistant") == bool(trained)
            if trained:
                assert trained.endswith("<|im_end|>") and r["segment"] == f"<|im_start|>assistant\n{trained}\n"
            elif r["role"] == "user":
                assert r["segment"].startswith(f"<|im_start|>user name={r['speaker']}\n")
        assert [r["turn"] for r in turns if r["turn"] is not None] == sorted(r["turn"] for r in turns if r["turn"] is not None)
    assert chat_format.rotate(spark.createDataFrame([], df.schema)).count() == 0
