import random
import re

from pyspark.sql import functions as F

from plantrace.llm import quotes


def plain(x):
    return re.sub(r"\s+", " ", x.lower()).strip()


def slow(rows):
    """(conv, turn) -> (reply, n_quotes, n_linked, parent, linked_by, depth, order); turns are distinct here."""
    parsed, out = {}, {}
    for c, t, text in rows:
        lines = []
        for x in re.split(r"\r?\n", text or ""):
            m = re.match(quotes.MARKS, x)
            lines.append((m[0].count(">") if m else 0, x[m.end() :] if m else x))
        own = [b for i, (n, b) in enumerate(lines) if n == 0 and not (i + 1 < len(lines) and lines[i + 1][0] and re.search(quotes.ATTRIBUTION, b))]
        runs = []
        for i, (n, b) in enumerate(lines):
            if i and lines[i - 1][0] == n:
                runs[-1][1].append(b)
            else:
                runs.append((n, [b]))
        reply = re.sub(r"\s+$", "", re.sub(r"^\s*\n", "", "\n".join(own)))
        parsed[c, t] = None if text is None else reply, [(n, "\n".join(b)) for n, b in runs if n and plain("\n".join(b))] if text is not None else []
    for c, t, _ in rows:
        earlier = sorted(x for d, x, _ in rows if d == c and x < t)
        texts = {x: {plain(y) for y in [parsed[c, x][0], *re.split(r"\n\s*\n", parsed[c, x][0]), *parsed[c, x][0].split("\n")]} for x in earlier if parsed[c, x][0] is not None}
        links = []
        for place, (level, q) in enumerate(parsed[c, t][1]):
            for norm in (plain(q), max(map(plain, q.split("\n")), key=lambda s: (len(s), s))):
                hits = [x for x in texts if norm in texts[x]]
                if hits:
                    links.append((level, place, max(hits)))
                    break
        parent = min(links)[2] if links else earlier[-1] if earlier else None
        out[c, t] = [parsed[c, t][0], len(parsed[c, t][1]), len(links), parent, "quote" if links else "previous" if earlier else None, None, len(earlier)]
    for c, t in sorted(out):
        p = out[c, t][3]
        out[c, t][5] = 0 if p is None else out[c, p][5] + 1
    return out


def test_random_conversations(spark):
    rng = random.Random(3)
    rows = []
    for c in range(6):
        said = []
        for t in sorted(rng.sample(range(5000), 30)):
            text = []
            for _ in range(rng.randint(0, 2)):
                if said and rng.random() < 0.8:
                    level = rng.randint(1, 3)
                    source = rng.choice(said).split("\n")
                    if rng.random() < 0.4:
                        text.append("On Monday somebody wrote:")
                    text += [">" * level + " " + x.upper() for x in (source if rng.random() < 0.6 else source[:1])]
            text += [" ".join(rng.choices(["yes", "no", "maybe", "Thanks", "a  b"], k=rng.randint(1, 4))) for _ in range(rng.randint(0, 3))]
            body = "\n".join(text)
            rows.append((c, t, None if rng.random() < 0.05 else body))
            said.append("\n".join(x for x in text if not x.startswith(">") and "wrote" not in x) or "none")
    want = slow(rows)
    df = spark.createDataFrame([(*r, "x") for r in rows], "conv_id long, turn long, text string, reply_order string")
    got = {(r.conv_id, r.turn): [r.reply, r.n_quotes, r.n_linked, r.parent_turn, r.linked_by, r.reply_depth, r.reply_order] for r in quotes.link(df).collect()}
    assert got == want
    assert sum(v[4] == "quote" for v in want.values()) > 30


def test_edges(spark):
    df = spark.createDataFrame([(None, 1, "Hello there"), (None, 2, "> hello  THERE\nyes"), (None, None, "> Hello there"), (5, 0, None), (5, 0, None), (5, 3, ""), (6, 1, ">> \n>")], "conv_id long, turn long, text string")
    got = sorted((str(r.conv_id), str(r.turn), str(r.reply), r.n_linked, str(r.parent_turn), str(r.linked_by), str(r.reply_order)) for r in quotes.link(df).collect())
    assert got == sorted([("None", "1", "Hello there", 0, "None", "None", "0"), ("None", "2", "yes", 1, "1", "quote", "1"), ("None", "None", "", 0, "None", "None", "None"), ("5", "0", "None", 0, "None", "None", "0"), ("5", "0", "None", 0, "None", "None", "0"), ("5", "3", "", 0, "0", "previous", "1"), ("6", "1", "", 0, "None", "None", "0")])
    assert quotes.link(df.limit(0)).count() == 0


def test_query_is_native_and_whole(spark):
    sf = "/root/testdata/sf0.01"
    out = quotes.op8(spark, sf)
    plan = out._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow|CartesianProduct", plan)
    rows = out.collect()
    source = spark.read.parquet(f"{sf}/conversations.parquet")
    assert len(rows) == source.count()
    texts = {(r.conv_id, r.turn): r.text for r in source.collect()}
    want = slow([(c, t, x) for (c, t), x in texts.items() if c < 20])
    assert {(r.conv_id, r.turn): [r.reply, r.n_quotes, r.n_linked, r.parent_turn, r.linked_by, r.reply_depth, r.reply_order] for r in rows if r.conv_id < 20} == want
    assert out.where(F.col("reply_order") != F.col("reply_depth")).count() == 0


def test_driver_holds_few_tasks_at_once(spark, monkeypatch):
    """No step shuffles often, as the driver keeps all tasks of a running step; rounds follow the blocks, not the turns, of a long conversation."""
    n, shuffles = 3000, []
    stored = quotes.stored

    def seen(df, *a):
        shuffles.append(len(re.findall(r"Exchange (?:hash|range|Single)", df._jdf.queryExecution().executedPlan().toString())))
        return stored(df, *a)

    monkeypatch.setattr(quotes, "stored", seen)
    # turn 2500 quotes turn 10, from another block; the rest reply to the turn before
    rows = [(1, t, f"line {t}" if t != 2500 else "> line 10\nyes") for t in range(n)]
    broadcast = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        got = {r.turn: (r.parent_turn, r.reply_depth, r.reply_order) for r in quotes.link(spark.createDataFrame(rows, "conv_id long, turn long, text string")).collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", broadcast)
    assert got == {t: (10 if t == 2500 else t - 1 if t else None, t if t < 2500 else t - 2489, t) for t in range(n)}
    assert max(shuffles) <= 6
    assert len(shuffles) <= 12
