"""Quotation linking against a plain version, on conversations with planted quotations, and against its SQL."""

import random
import re
from collections import defaultdict

import duckdb
import pyarrow as pa

from itemset_engine.llm import quotation
from itemset_engine.llm.queries import oracle_sql

MARK = re.compile(r"^(?: {0,3}>)+ ?")


def parsed(text):
    """Runs of ``(level, [line])`` of a text."""
    out, fresh = [], True
    for line in text.split("\n"):
        m = MARK.match(line)
        level = m[0].count(">") if m else 0
        body = re.sub(r"[\s!-/:-@\[-`{-~]+", " ", MARK.sub("", line).lower()).strip()
        if not body:
            fresh = True
            continue
        if fresh or out[-1][0] != level:
            out.append((level, []))
        out[-1][1].append(body)
        fresh = False
    return out


def linked(turns):
    """``{turn: (parent, position)}`` of one conversation ``{turn: text}``."""
    runs = {t: parsed(x) for t, x in turns.items()}
    parent = {}
    for t in sorted(turns):
        votes = defaultdict(int)
        for level, lines in runs[t]:
            if not level:
                continue
            earlier = [s for s in turns if s < t]
            whole = [s for s in earlier if (0, lines) in runs[s] and len(lines) > 1]
            if whole:
                votes[level, max(whole)] += sum(len(x.split(" ")) for x in lines)
                continue
            for x in lines:
                some = [s for s in earlier if any(not v and x in body for v, body in runs[s])]
                if some:
                    votes[level, max(some)] += len(x.split(" "))
        shallow = [(n, s) for (v, s), n in votes.items() if v == min(k[0] for k in votes)]
        parent[t] = max(shallow)[1] if shallow else t - 1 if t - 1 in turns else None
    children = defaultdict(list)
    for t, p in parent.items():
        children[p].append(t)
    order, todo = [], sorted(children[None], reverse=True)
    while todo:
        t = todo.pop()
        order.append(t)
        todo += sorted(children[t], reverse=True)
    return {t: (parent[t], order.index(t)) for t in turns}


def planted(seed, convs=40):
    r = random.Random(seed)
    vocab = ["yes", "no", "thanks", "plan", "server", "build", "Ship it!", "ok", "maybe not", "tomorrow"]
    said = lambda: "\n".join(" ".join(r.choice(vocab) for _ in range(r.randint(1, 4))) if r.random() < 0.85 else "" for _ in range(r.randint(1, 5)))
    out = {}
    for c in range(convs):
        turns = {}
        for t in range(r.randint(1, 14)):
            if r.random() < 0.1:
                continue
            parts = []
            for _ in range(r.choice((0, 0, 1, 2))):
                if turns:
                    lines = turns[r.choice(sorted(turns))].split("\n")
                    a = r.randrange(len(lines))
                    piece = lines[a : a + r.randint(1, 4)] if r.random() < 0.5 else lines
                    parts.append("\n".join("> " + x.upper() if r.random() < 0.9 else ">> " + x for x in piece))
            turns[t] = "\n\n".join([*parts, said()])
        out[c] = turns
    return out


def test_planted_quotations(spark):
    every = planted(7)
    every[900] = {k: "yes" if k % 3 else f"> yes\nstep {k}" for k in range(9000, 9060)}  # crosses no bucket
    every[901] = {4090 + k: "same words" if k in (0, 3) else "> same words\nx" for k in range(12)}  # crosses one
    rows = [(c, t, "u", x) for c, turns in every.items() for t, x in turns.items()]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = quotation.run_query(spark, df).collect()
    want = {(c, t): w for c, turns in every.items() for t, w in linked(turns).items()}
    assert sum(r.link == "quote" for r in got) > 60
    assert {(r.conv_id, r.turn): (r.reply_to, r.position) for r in got} == want
    con = duckdb.connect()
    con.register("conversations", pa.Table.from_pylist([dict(zip(("conv_id", "turn", "role", "text"), r, strict=True)) for r in rows]))
    cur = con.execute(oracle_sql()["op6_quotation_linking"])
    names = [c[0] for c in cur.description]
    assert sorted(tuple(map(str, r)) for r in cur.fetchall()) == sorted(tuple(str(r[c]) for c in names) for r in got)
    ordered = [(r.conv_id, r.position) for r in quotation.conversations(df).collect()]
    assert ordered == sorted(ordered)
