import pytest
from pyspark.sql import functions as F

from sparkmatch.operators import canonical as C
from sparkmatch.operators import dominant as D
from sparkmatch.operators import measures as M
from sparkmatch.operators import ownercompute as O
from sparkmatch.operators import partitioning as P
from sparkmatch.operators import protocol, requestset
from sparkmatch.operators.components import components
from sparkmatch.operators.exchange import EXCHANGES, make_exchange
from sparkmatch.sources.workloads import WORKLOADS
from sparkmatch.storage import durable
from tests.test_matching import pairs


@pytest.fixture(scope="module")
def handoff(spark, sf):
    e = durable(WORKLOADS["handoff"](spark, sf).select("u", "v", "w"))
    own = durable(P.owner_block(C.vertices(e), 4))
    return e, own, durable(C.with_parts(C.arcs(e), own))


@pytest.mark.parametrize("exchange", sorted(EXCHANGES))
def test_transports_give_the_same_matching(handoff, exchange):
    e, own, a = handoff
    run = protocol.run_supersteps(a, 4, exchange)
    assert pairs(run.matching) == pairs(D.dominant_matching(e, "id"))
    s = M.message_stats(run.messages).first()
    assert s["most_per_incidence"] <= 2 and run.messages.count() == sum(x["messages"] for x in run.steps)
    assert run.steps[-1]["messages"] == 0 == run.steps[-1]["active_ghosts"]
    assert run.messages.filter("src_part = dst_part").count() == 0


def test_every_vertex_its_own_owner(spark):
    """Fixture: parking equals greedy, eager refusal loses weight, on synchronous single-vertex owners."""
    e = durable(WORKLOADS["handoff"](spark, "/root/testdata/sf0.01").select("u", "v", "w"))
    own = durable(P.owner_block(C.vertices(e), 150).coalesce(1))
    a = durable(C.with_parts(C.arcs(e), own).coalesce(1))
    park, eager = (protocol.run_supersteps(a, 150, "one_sided" if policy == "eager" else "nbr_coll", policy) for policy in ("park", "eager"))
    assert M.matching_stats(park.matching).first()["weight"] == 2336925
    assert M.matching_stats(eager.matching).first()["weight"] < 2336925
    assert M.message_stats(park.messages).first()["most_per_incidence"] == 1
    assert M.message_stats(eager.messages).first()["most_per_incidence"] <= 2
    cases = {r["case_no"] for r in protocol.classify_cases(park.messages).collect()}
    assert cases <= {1, 2, 3, 4, 5} and 1 in cases


def test_owner_functions_do_not_change_the_answer(handoff):
    e, _, _ = handoff
    want = pairs(D.dominant_matching(e, "id"))
    for own, p in ((P.owner_hash(C.vertices(e), 3), 3), (P.owner_balanced(C.vertices(e), 5).select("vid", "part"), 5), (P.owner_block(C.vertices(e), 1), 1)):
        assert pairs(protocol.protocol_matching(e, durable(own), p).matching) == want


def test_request_set_baseline(handoff):
    e, own, _ = handoff
    run = requestset.request_set_matching(e, own, 4)
    assert pairs(run.matching) == pairs(D.dominant_matching(e, "id")) and run.requests and run.notices
    with pytest.raises(ValueError):
        requestset.request_set_matching(e, own, 4, max_edges=3)


def test_exchanges_keep_rows(handoff):
    _, _, a = handoff
    out = a.filter("src_part <> dst_part").selectExpr("1 as ctx", "dst as target", "src as sender", "src_part", "dst_part")
    want = sorted(map(tuple, out.collect()))
    for name in EXCHANGES:
        assert sorted(map(tuple, make_exchange(name, a, 4).run(out).collect())) == want


def test_slots_are_disjoint_and_inside(handoff):
    _, _, a = handoff
    out = a.filter("src_part <> dst_part").selectExpr("1 as ctx", "dst as target", "src as sender", "src_part", "dst_part")
    put = P.put_slots(out, P.remote_layout(P.send_layout(a)))
    assert put.select("dst_part", "slot").distinct().count() == put.count()
    assert put.filter("slot >= remote_base + capacity").count() == 0


def test_process_graph_numbers(spark):
    e = durable(WORKLOADS["trade"](spark, "/root/testdata/sf0.01").select("u", "v", "w"))
    own = durable(P.owner_block(C.vertices(e), 16))
    a = durable(C.with_parts(C.arcs(e), own))
    s = M.process_stats(P.process_graph(a), 16).first()
    assert (s["ep"], s["d_max"]) == (29, 15) and round(s["d_avg"], 2) == 3.62 and round(s["sd_degree"], 2) == 4.30 and round(s["rms_degree"], 2) == 5.62
    g = M.augmented_edge_stats(a, 16).first()
    assert (g["total"], g["biggest"]) == (95428, 25160) and round(g["deviation"], 1) == 7223.1
    assert g["total"] == e.count() + a.filter("src_part < dst_part").count()


def test_transport_model(spark):
    log = [(0, 0, 1)] * 10 + [(0, 1, 0)] * 2 + [(1, 2, 1)] * 3
    messages = spark.createDataFrame(log, "step int, src_part int, dst_part int")
    degrees = spark.createDataFrame([(0, 1), (1, 2), (2, 1)], "part int, deg long")
    got = {r["variant"]: r for r in M.transport_model(messages, degrees, latency=1.0, put=0.5, byte=0.0).collect()}
    assert got["p2p"]["seconds"] == 15  # owner 1 handles all messages
    assert got["one_sided"]["seconds"] == max(5 + 2, 1 + 3) + max(1.5 + 2, 0 + 3)
    assert got["nbr_coll"]["seconds"] == 2 * 2 * 2 and got["nbr_coll"]["widest"] == 2
    assert {r["seconds"] for r in M.transport_model(messages.limit(0), degrees).collect()} == {0.0}


def test_modelled_transports_follow_the_process_graph(spark, sf):
    """Few neighbours favour the collective; a complete process graph with little to send favours single messages."""
    from sparkmatch.experiments import modelled_transports

    t = {(r["graph"], r["variant"]): r["seconds"] for r in modelled_transports(spark, sf, (("rgg", 8), ("sbm", 64))).collect()}
    assert t["rgg", "nbr_coll"] < t["rgg", "p2p"] and t["rgg", "one_sided"] < t["rgg", "p2p"]
    assert t["sbm", "p2p"] < t["sbm", "nbr_coll"]


def test_ghost_estimate(handoff):
    _, _, a = handoff
    exact = {r["part"]: r["n"] for r in P.ghosts(a).groupBy("part").agg(F.count("*").alias("n")).collect()}
    got = {r["part"]: r["estimate"] for r in P.ghost_estimate(a).collect()}
    assert got.keys() == exact.keys() and all(abs(got[k] - n) <= 1 + 0.1 * n for k, n in exact.items())


def test_bfs_and_components_through_every_transport(spark, handoff):
    e, own, a = handoff
    near = {}
    for r in e.collect():
        near.setdefault(r["u"], set()).add(r["v"])
        near.setdefault(r["v"], set()).add(r["u"])
    root = min(near)
    level, front = {root: 0}, [root]
    for x in front:
        for y in sorted(near[x]):
            if y not in level:
                level[y] = level[x] + 1
                front.append(y)
    for exchange in EXCHANGES:
        got, traffic = O.bfs(e, spark.createDataFrame([(root,)], "vid long"), own, exchange)
        assert {r["vid"]: r["level"] for r in got.collect()} == level
        labels = O.owner_computes(own.select("vid", "part"), a, O.components_program(), exchange)[0]
        assert {r["value"] for r in labels.collect()} == {root}


def test_components(spark):
    import random

    rng = random.Random(3)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(1000, 1100)] + [(7, 7)]
    parent = {x: x for e in edges for x in e}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        ra, rb = root(a), root(b)
        parent[max(ra, rb)] = min(ra, rb)
    got = {r["vid"]: r["label"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {x: root(x) for x in parent}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_variants_against_a_plain_simulator(spark):
    """Refusal, invalidation and exit variants equal a simulation of single messages, owners and supersteps."""
    import random

    rng = random.Random(5)
    rows = [(a, b, rng.randint(1, 30)) for a in range(14) for b in range(a + 1, 14) if rng.random() < 0.35]
    from tests.test_matching import frame

    e = frame(spark, rows)
    own = spark.createDataFrame([(x, x % 3) for x in range(14)], "vid bigint, part int")
    a = durable(C.with_parts(C.arcs(e), own))
    best = pairs(D.dominant_matching(e, "id"))
    for policy, invalidate, exit_rule in (("park", True, "global"), ("park", False, "global"), ("eager", True, "global"), ("eager", False, "global"), ("literal", True, "global"), ("literal", False, "global"), ("park", True, "local"), ("eager", True, "local")):
        run = protocol.run_supersteps(a, 3, "p2p", policy, invalidate, exit_rule)
        mates, log = simulate(rows, {x: x % 3 for x in range(14)}, policy, invalidate, exit_rule)
        got = pairs(run.matching)
        assert {(u, v) for u, v, *_ in got} == mates, (policy, invalidate, exit_rule)
        assert sorted((r["ctx"], r["target"], r["sender"], r["step"]) for r in run.messages.collect()) == sorted(log)
        if policy == "park" and exit_rule == "global":
            assert got == best
        if not invalidate:
            assert not any(m[0] == protocol.INVALID for m in log)
    with pytest.raises(ValueError):
        protocol.run_supersteps(a, 3, reject_policy="other")


def simulate(edges, owner, policy, invalidate, exit_rule):
    """(pairs, messages (ctx, target, sender, step)) by sets: each vertex has its candidates, its open edges and who waits for it."""
    weight = {frozenset((u, v)): w for u, v, w in edges}
    near = {x: {y for k in weight for y in k if x in k and y != x} for x in {z for k in weight for z in k}}
    cand, opened, waits = {x: set(s) for x, s in near.items()}, {x: set(s) for x, s in near.items()}, {x: set() for x in near}
    point, matched, log, boxes, step = dict.fromkeys(near), set(), [], {}, 0
    work = []

    def send(ctx, target, sender, out):
        out.append((ctx, target, sender, step))

    def shut(x, y):
        cand[x].discard(y), opened[x].discard(y), waits[x].discard(y)

    def choose(x, out):
        point[x] = max(cand[x], key=lambda y: (weight[frozenset((x, y))], y), default=None)
        y = point[x]
        if y is None:
            for z in sorted(opened[x], key=lambda z: (-weight[frozenset((x, z))], -z)) if invalidate else ():
                shut(x, z)
                if owner[z] == owner[x]:
                    lose(z, x)
                else:
                    send(3, z, x, out)
            return
        if owner[y] == owner[x]:
            if point[y] == x and y not in matched:
                join(x, y)
            return
        cand[x].discard(y)
        send(1, y, x, out)
        if y in waits[x]:
            join(x, y)

    def join(x, y):
        for z in (x, y):
            if owner[z] == owner[x] and z not in matched:
                matched.add(z)
                work.append(("release", z))

    def lose(x, y):
        shut(x, y)
        if point[x] == y and x not in matched:
            work.append(("choose", x))

    def settle(out):
        while work:
            what, x = work.pop()
            if what == "choose":
                if x not in matched and (point[x] is None or point[x] not in opened[x]):
                    choose(x, out)
                continue
            for y in sorted(opened[x], key=lambda y: (-weight[frozenset((x, y))], -y)):
                shut(x, y)
                if y == point[x]:
                    continue
                if owner[y] == owner[x]:
                    lose(y, x)
                else:
                    send(2, y, x, out)

    while True:
        sent = []
        for part in sorted(set(owner.values())):
            mine, out = sorted(x for x in near if owner[x] == part), []
            if step == 0:
                for x in mine:
                    if x not in matched and point[x] is None:
                        choose(x, out)
                        settle(out)
            elif exit_rule == "local" and not any(owner[y] != part for x in mine for y in cand[x]):
                continue
            for ctx, x, y in sorted(boxes.get(part, [])):
                if ctx == 1:
                    if x not in matched and y in opened[x]:
                        if point[x] == y:
                            join(x, y)
                        elif policy == "park":
                            waits[x].add(y)
                        else:
                            shut(x, y)
                            send(2, y, x, out)
                elif ctx == 3 and policy == "literal":
                    shut(x, y)
                elif y in opened[x]:
                    lose(x, y)
                settle(out)
            sent += out
        log += sent
        if not sent:
            break
        boxes = {}
        for ctx, target, sender, _ in sent:
            boxes.setdefault(owner[target], []).append((ctx, target, sender))
        step += 1
    return {(x, point[x]) for x in matched if point[x] is not None and x < point[x]}, log
