import random

import pytest

from livejoin.llm import revisits

SCHEMA = "record_id string, url string, ts long, kind string, etag string, last_modified string, headers map<string,string>, canonical string"


@pytest.mark.parametrize("split", [200_000, 5])
def test_as_of(spark, split):
    rng = random.Random(split)
    rows = []
    for k in range(400):
        url = rng.choice(["http://WWW.a.org:80/x/", "https://a.org/x#f", "http://b.org/?q", None, "http://c.org"] if k % 3 else ["http://a.org/x"])
        kind = rng.choice(["response", "revisit", "metadata"])
        rows.append((f"{k:04d}", url, rng.choice([None, *range(60)]), kind, rng.choice([None, "e1", "e2"]), rng.choice([None, "d1"]), None if k % 9 == 0 else {"ETag": f"t{k}", "Date": str(k), "Content-Length": str(k)}, "clash"))
    rows.append(rows[1])
    canon = lambda u: None if u is None else {"http://WWW.a.org:80/x/": "a.org/x", "https://a.org/x#f": "a.org/x", "http://a.org/x": "a.org/x", "http://b.org/?q": "b.org/?q", "http://c.org": "c.org"}[u]
    want = []
    for i, url, ts, kind, etag, day, headers, _ in rows:
        if kind != "revisit":
            continue
        earlier = [r for r in rows if r[3] == "response" and url is not None and canon(r[1]) == canon(url) and r[2] is not None and ts is not None and r[2] < ts]
        best = max(earlier, key=lambda r: (r[2], r[0]), default=None)
        if best is None:
            want.append((i, None, "no_earlier_response", None))
        elif etag is None and day is None:
            want.append((i, None, "no_validator", None))
        elif (etag == best[4]) if etag is not None else (day == best[5]):
            allowed = {k: v for k, v in (headers or {}).items() if k.lower() in revisits.PERMITTED}
            merged = {k: v for k, v in (best[6] or {}).items() if k.lower() not in {x.lower() for x in allowed}} | allowed
            want.append((i, best[0], "resolved", str(sorted(merged.items()))))
        else:
            want.append((i, None, "validator_mismatch", None))
    got = revisits.resolve_revisits(spark.createDataFrame(rows, SCHEMA), split_rows=split).collect()
    assert sorted(map(str, ((r.record_id, r.resolved_id, r.outcome, None if r.headers is None else str(sorted(r.headers.items()))) for r in got))) == sorted(map(str, want))


def test_empty(spark):
    assert revisits.resolve_revisits(spark.createDataFrame([], SCHEMA)).count() == 0
