"""Fixed schemas of the tables that the engine passes around."""

from __future__ import annotations

GRAM = "struct<pos:int,gram:string>"
GRAMS = f"array<{GRAM}>"
STRINGS = "sid long, s string"
QUERIES = "qid long, q string, k int, source_sid long"
POSTINGS = "gram string, sid long, pos int, slen int"
ANSWERS = "qid long, sid long, dist int"
PROFILE = f"struct<grams:{GRAMS},damage:array<int>,reach:array<int>,loss_topk:array<int>,loss_dp:array<int>>"
FACTS = "struct<n_grams:int,loss_topk:array<int>,loss_dp:array<int>>"
RESULTS = "experiment string, collection string, n long, ratio double, w1 long, q_min int, k int, method string, metric string, value double"
TRACE = "level int, ord int, g string, g1 string, g2 string, c_size long, l1_size long, l2_size long, p2 long, p3 long, p4 long, gain double, accepted boolean"
