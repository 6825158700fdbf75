"""Relations that the operators exchange.

INSTANCE   process, case_id, activity, occ, t_start, t_end, tie, outputs: one activity of one run
SEQUENCE   process, case_id, steps: a run as its ordered activities
VARIANT    process, steps, n_cases: distinct runs with counts; s and e of a step are ranks of its times
PAIRS      process, u, uo, v, vo, n_before, n_after, n_overlap, n_together, with (u, uo) < (v, vo)
EDGES      process, u, uo, v, vo, support; uo and vo number occurrences and are 1 in unlabelled graphs
"""

STEPS = "array<struct<activity:string, occ:int, s:int, e:int>>"
EDGE_COLUMNS = ["process", "u", "uo", "v", "vo"]
EDGES = "process string, u string, uo int, v string, vo int, support long"
PLAIN_EDGES = "process string, u string, v string"
BEGIN, FINISH = "__begin__", "__finish__"
