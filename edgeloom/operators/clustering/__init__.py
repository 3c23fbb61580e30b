"""Vertex clustering: nearest-centre and edge-aware rules, in bulk rounds and as an exact fold.

State tables (all with ``level``): clusters keep sums, never means, so deltas add up in any order.

CLUSTER     level, cluster_id, sx, sy, n, n_from, n_to        centre = (sx / n, sy / n)
SUPER_EDGE  level, c_lo, c_hi, w, w_fwd, w_rev, batch_no
"""
