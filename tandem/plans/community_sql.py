"""SQL of community extraction and its upkeep, written apart from the operators:
the widest bottleneck of all pairs of users by squaring, instead of a forest."""

from __future__ import annotations

from tandem.sources import carriers as S

#: Squarings; paths of up to 2**7 edges, enough for the 125 users of the cohort.
_SQUARINGS = 7
_END = 9223372036854775807


def bottlenecks(edges: str, users: str, p: str = "") -> str:
    """{p}ranked: edges numbered in the order of deletion; {p}wide(a, b, r): the
    largest number r such that edges from r on connect a and b."""
    steps = [f"""{p}ranked AS MATERIALIZED (SELECT lo, hi, weight, row_number() OVER (ORDER BY weight, lo, hi) AS r FROM {edges}),
{p}b0 AS MATERIALIZED (SELECT lo AS a, hi AS b, r FROM {p}ranked UNION ALL SELECT hi, lo, r FROM {p}ranked UNION ALL SELECT usr, usr, {_END} FROM {users})"""]
    for k in range(1, _SQUARINGS + 1):
        steps.append(f"{p}b{k} AS MATERIALIZED (SELECT x.a, y.b, max(least(x.r, y.r)) AS r FROM {p}b{k - 1} x JOIN {p}b{k - 1} y ON x.b = y.a GROUP BY 1, 2)")
    steps.append(f"{p}wide AS MATERIALIZED (SELECT a, b, r FROM {p}b{_SQUARINGS})")
    steps.append(f"{p}tree AS MATERIALIZED (SELECT lo, hi, weight, e.r, row_number() OVER (ORDER BY e.r) AS cut_rank FROM {p}ranked e JOIN {p}wide w ON a = lo AND b = hi AND w.r = e.r)")
    return ",\n".join(steps)


def members(k: int, users: str = "users_", p: str = "", out: str = "members") -> str:
    """{out}(usr, community) once the lightest edges are deleted until k pieces are left."""
    return f"""{p}cut{k} AS MATERIALIZED (SELECT coalesce(max(r), 0) AS r FROM {p}tree WHERE cut_rank <= {k} - ((SELECT count(*) FROM {users}) - (SELECT count(*) FROM {p}tree))),
{out} AS MATERIALIZED (SELECT a AS usr, CAST(dense_rank() OVER (ORDER BY min(b)) AS INT) AS community FROM {p}wide, {p}cut{k} c WHERE {p}wide.r > c.r GROUP BY a)"""


USERS = "users_ AS (SELECT DISTINCT usr FROM audience)"
COHORT = f"WITH {S.SQL_AUDIENCE['cohort']}, {S.SQL_EDGES}, {USERS}, {bottlenecks('edges', 'users_')}"


def cohort_members(k: int) -> str:
    return f"{COHORT}, {members(k)}"


#: All connections from the source year's start to the first test month's end.
REBUILT = f"WITH {S.sql_dated('none', S.SOURCE_START, S.TEST_MONTHS[0])}, {S.SQL_EDGES}, {USERS}, {bottlenecks('edges', 'users_')}, {members(20)}"

_K = 20
_EDGES_OF = "SELECT a.usr AS lo, b.usr AS hi, count(*) AS weight FROM {0} a JOIN {0} b ON a.item_id = b.item_id AND a.usr < b.usr GROUP BY 1, 2"
_PERIOD = S.sql_dated("none", S.SOURCE_END, S.TEST_MONTHS[0]).split("audience AS", 1)[1]
#: The state of the source year at k = 20 and one maintained month.
MONTH = f"""WITH RECURSIVE {S.sql_dated('none', S.SOURCE_START, S.SOURCE_END)}, {S.SQL_EDGES}, {USERS}, {bottlenecks('edges', 'users_')}, {members(_K, out='old')},
surviving AS MATERIALIZED (SELECT lo, hi, weight, e.r FROM ranked e, cut{_K} c WHERE e.r > c.r),
limit_ AS MATERIALIZED (SELECT coalesce(min(weight), 0) AS w FROM surviving),
month_ AS {_PERIOD},
new_ AS MATERIALIZED ({_EDGES_OF.format('month_')}),
links AS MATERIALIZED (SELECT least(x.community, y.community) AS a, greatest(x.community, y.community) AS b, max(weight) AS m FROM new_ JOIN old x ON lo = x.usr JOIN old y ON hi = y.usr GROUP BY 1, 2),
tied AS (SELECT a, b FROM links, limit_ WHERE m > w AND a <> b UNION ALL SELECT b, a FROM links, limit_ WHERE m > w AND a <> b),
reach(u, v) AS (SELECT DISTINCT community, community FROM old UNION SELECT reach.u, tied.b FROM reach JOIN tied ON reach.v = tied.a),
ids AS MATERIALIZED (SELECT u AS old_id, CAST(min(v) AS INT) AS new_id FROM reach GROUP BY 1),
inside AS MATERIALIZED (SELECT x.new_id AS c, max(m) AS m FROM links JOIN ids x ON a = x.old_id JOIN ids y ON b = y.old_id WHERE x.new_id = y.new_id GROUP BY 1),
merged_ids AS (SELECT DISTINCT new_id AS c FROM ids WHERE new_id <> old_id),
flagged AS MATERIALIZED (
  SELECT DISTINCT new_id AS community, CASE WHEN new_id IN (SELECT c FROM merged_ids) THEN 'merged' ELSE 'strong' END AS reason
  FROM ids LEFT JOIN inside ON c = new_id, limit_ WHERE new_id IN (SELECT c FROM merged_ids) OR coalesce(m, 0) > w)"""

#: Merged communities split at their lightest edges until there are 20 again.
SPLIT = f"""{MONTH}, united AS MATERIALIZED (SELECT usr, new_id AS community FROM old JOIN ids ON community = old_id),
own AS MATERIALIZED (SELECT usr, community FROM united WHERE community IN (SELECT community FROM flagged)),
graph AS (SELECT lo, hi, coalesce(s.weight, 0) + coalesce(n.weight, 0) AS weight FROM surviving s FULL JOIN new_ n USING (lo, hi)),
inner_ AS (SELECT lo, hi, weight FROM graph JOIN own x ON lo = x.usr JOIN own y ON hi = y.usr WHERE x.community = y.community),
{bottlenecks('inner_', 'own', 's_')},
s_cut AS MATERIALIZED (SELECT coalesce(max(r), 0) AS r FROM s_tree WHERE cut_rank <= {_K} - (SELECT count(DISTINCT community) FROM united)),
named AS (SELECT usr, community, component, min(component) OVER (PARTITION BY community) AS first_ FROM (
  SELECT a AS usr, min(b) AS component FROM s_wide, s_cut c WHERE s_wide.r > c.r GROUP BY a) JOIN own USING (usr)),
fresh AS (SELECT component, row_number() OVER (ORDER BY component) + (SELECT max(community) FROM united) AS id FROM (SELECT DISTINCT component FROM named WHERE component <> first_)),
members AS MATERIALIZED (
  SELECT usr, CAST(coalesce(id, community) AS INT) AS community FROM named LEFT JOIN fresh USING (component) WHERE (SELECT count(DISTINCT community) FROM united) < {_K}
  UNION ALL SELECT usr, community FROM united WHERE usr NOT IN (SELECT usr FROM own) OR (SELECT count(DISTINCT community) FROM united) >= {_K})"""
