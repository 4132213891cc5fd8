import os
import re
from collections import defaultdict

import pytest

from cubefind.llm.queries import RULES
from cubefind.llm.url_filter import judge

SF = "/root/testdata/sf0.1"
PAGES = "page_id long, url string, html string"


def split(url):
    if url is None or "://" not in url:
        return "", ""
    host, path = re.match(r"(?s)([^/?#]*)([^?#]*)", url.split("://", 1)[1]).groups()
    return re.sub("[A-Z]", lambda m: m[0].lower(), host), path


def rule_of(host, path):
    fits = [(len(h + p), h + p, v) for h, p, v in RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits)[1:] if fits else (None, None)


def brute(rows, levels=4, many=12, z=2.58, evidence=5, purity=0.8, strength=4.0):
    seen = []
    tree = {}
    for page, url in rows:
        host, path = split(url)
        rule, verdict = rule_of(host, path)
        text = re.sub(r"[0-9]+", "{n}", re.sub(r"[0-9a-f]*[0-9][0-9a-f]{7,}", "{h}", path))
        s = [x for x in text.split("/") if x]
        s = tuple(s if len(s) <= levels else [*s[: levels - 1], "/".join(s[levels - 1 :])])
        seen.append((page, host, path, rule, verdict, s))
        n = tree.setdefault((host, s), [0, 0, 0])
        n[0] += 1
        n[1] += rule is not None
        n[2] += verdict == "block"
    template = {k: k[1] for k in tree}
    for level in range(levels):
        kids = defaultdict(lambda: defaultdict(int))
        for k, t in template.items():
            if len(t) > level:
                kids[k[0], t[:level]][t[level]] += tree[k][0]
        for k, t in template.items():
            if len(t) > level:
                c = kids[k[0], t[:level]].values()
                if sum(c) ** 2 / sum(x * x for x in c) >= many:
                    template[k] = (*t[:level], "*", *t[level + 1 :])
        nodes = defaultdict(lambda: defaultdict(lambda: defaultdict(lambda: [0, 0, 0])))
        for k, t in template.items():
            if len(t) > level and t[level] != "*":
                leaf = nodes[k[0], t[:level]][t[level]][t[level + 1 :]]
                for i in range(3):
                    leaf[i] += tree[k][i]
        alike = set()
        for node, branches in nodes.items():
            of_tail = defaultdict(int)
            for leaves in branches.values():
                for tail, leaf in leaves.items():
                    of_tail[tail] += leaf[0]
            whole, freedom = sum(of_tail.values()), len(of_tail) - 1
            sums = {c: [sum(x[i] for x in leaves.values()) for i in range(3)] for c, leaves in branches.items()}
            pool = [sum(x[i] for x in sums.values() if x[1] >= evidence) for i in range(3)]
            p = (pool[2] + 0.5) / (pool[1] + 1)
            found = []
            for c, leaves in branches.items():
                own, m, bad = sums[c]
                distance = sum((leaves.get(t, [0])[0] - own * n / whole) ** 2 / (own * n / whole) for t, n in of_tail.items())
                if distance <= freedom + z * (2 * freedom) ** 0.5 + 1e-9 and (m < evidence or abs(bad / m - p) <= z * (p * (1 - p) / m) ** 0.5):
                    found.append(c)
            if len(found) > 1:
                alike |= {(*node, c) for c in found}
        for k, t in template.items():
            if len(t) > level and (k[0], t[:level], t[level]) in alike:
                template[k] = (*t[:level], "+", *t[level + 1 :])
    total = [sum(v[i] for v in tree.values()) for i in range(3)]
    overall = total[2] / total[1] if total[1] else 0.0
    sums, of_host = defaultdict(lambda: [0, 0]), defaultdict(lambda: [0, 0])
    for k, t in template.items():
        for place in (sums[k[0], t], of_host[k[0]]):
            place[0] += tree[k][1]
            place[1] += tree[k][2]
    out = []
    for page, host, path, rule, verdict, s in seen:
        n, bad = sums[host, template[host, s]]
        prior = (of_host[host][1] + strength * overall) / (of_host[host][0] + strength)
        rejected = n >= evidence and (bad + strength * prior) / (n + strength) >= purity
        out.append((str(page), host, path, str(rule), verdict or ("block" if rejected else "allow"), "/" + "/".join(template[host, s])))
    return sorted(out)


def rows():
    out = []
    for i in range(300):
        out.append((i, f"https://{['a.example', 'b.example', 'example'][i % 3]}.com/{['en', 'de', 'fr'][i % 5 % 3]}/{i}{['', '.html', '/', '?x=/en/', '#/en/'][i % 5]}"))
        out.append((1000 + i, f"http://M.Example.{['net', 'org'][i % 2]}/{['de', 'es', 'en'][i % 7 % 3]}/{i}"))
        out.append((2000 + i, f"http://shop.com/{['en', 'fr'][i % 2]}/{chr(97 + i % 26)}{chr(97 + i // 26)}item/{i}/a/b/c/d"))
        out.append((3000 + i, f"http://x.org/{['es', 'it'][i % 2]}/p{i % 4}/deadbeef{i:08x}"))
    out += [(9001, None), (9002, "no scheme /en/"), (9003, "http://com/en/x"), (9004, "http://notcom/en/x"), (9005, "HTTPS://EXAMPLE.COM/en/7198"), (9006, "http://a.com"), (9007, "http://a.com?/en/"), (9008, "x://y://com/en/"), (9009, "http://a.com/en/\nnew"), (9010, ""), (9001, None)]
    return out


def check(spark, data):
    df = spark.createDataFrame([(p, u, "") for p, u in data], PAGES).repartition(3).cache()
    got = judge(df, RULES).collect()
    assert sorted((str(r.page_id), r.host, r.path, str(r.rule), r.verdict, r.template) for r in got) == brute(data)
    return got


def test_against_plain_tree(spark):
    got = check(spark, rows())
    assert any(r.verdict == "block" and r.rule is None for r in got) and any(r.verdict == "allow" and r.rule is None for r in got)
    assert {"*", "+"} <= {x for r in got for x in r.template.split("/")}


@pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")
def test_templates_decide_urls_without_a_rule(spark):
    data = [(r.page_id, r.url) for r in spark.read.parquet(f"{SF}/pages.parquet").collect()]
    free = [r for r in check(spark, data) if r.rule is None]
    assert len({r.verdict for r in free}) == 2


def test_wildcards_do_not_depend_on_the_number_of_rows(spark):
    data = [(i, f"http://h.test/{chr(97 + i % 20)}x/{'ab'[i % 2]}") for i in range(200)]
    templates = lambda k: {r.template for r in check(spark, data * k)}
    assert templates(1) == templates(20) and any(t.startswith("/*") for t in templates(1))


def test_other_columns_are_ignored(spark):
    from pyspark.sql import functions as F

    data = rows()[:300] + [(7, "http://a.com/en/" + "x" * 200_000 + "/1")]
    df = spark.createDataFrame([(p, u, "") for p, u in data], PAGES)
    for name in ("host", "path", "rule", "verdict", "shape", "template", "best", "label", "row_id", "n", "seen", "bad", "parent", "child", "tail"):
        df = df.withColumn(name, F.lit(name))
    got = judge(df.cache(), RULES).collect()
    assert sorted((str(r.page_id), r.host, r.path, str(r.rule), r.verdict, r.template) for r in got) == brute(data)


def test_edges(spark):
    check(spark, [(None, None), (1, "http://com/en/"), (1, "http://com/en/")])
    assert judge(spark.createDataFrame([], PAGES), RULES).count() == 0


def test_given_labels_reject_a_template(spark):
    from pyspark.sql import functions as F

    data = [(i, f"http://h.test/{'bad' if i % 2 else 'good'}/{i}", "") for i in range(200)]
    df = spark.createDataFrame(data, PAGES).cache()
    label = F.when(F.col("page_id") < 60, F.col("url").contains("/bad/").cast("int"))
    got = judge(df, [], label).collect()
    assert all((r.verdict == "block") == ("/bad/" in r.path) for r in got)
