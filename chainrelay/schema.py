"""Fixed schemas of the engine's tables; ids and positions are integers only."""

VERTEX = "vid long, tag string"
EDGE = "src long, dst long"
CHAIN = "vid long, cid long, oid int"
CONTOUR = "p_vid long, p_cid long, p_oid int, q_vid long, q_cid long, q_oid int"
CANDIDATE = "relay long, p_vid long, q_vid long, entry_oid int, exit_oid int"
LABEL_OUT = "vid long, cid long, oid int, relay long, entry_oid int"
LABEL_IN = "vid long, cid long, oid int, relay long, exit_oid int"
QUERY = "qid long, u long, v long"
ANSWER = "qid long, u long, v long, reachable boolean"
METRIC = "dataset string, method string, metric string, value double"
CELL = ["p_vid", "p_cid", "p_oid", "q_vid", "q_cid", "q_oid"]
