"""What a particle learns along its way from a source to a destination: one transition after each step.  NumPy only."""

from __future__ import annotations

import numpy as np

LIVE, LEFT, EXPIRED, EXITED, CAPPED, MAXLEN = range(6)
STATUS = ("live", "left_domain", "expired", "exited", "capped", "max_len")


def teleconnect_update(state: dict, inside, gone, elapsed, at_end, c, cutoff: int, horizon: int, stop_at_exit: bool = True, inclusive: bool = False):
    """Change the state arrays (arrival_n with -1 for not yet, resid_n, c_sum, c_n, status) in place.

    Tests in order: leaving the domain, the cutoff, the destination.  The cutoff wins a tie unless `inclusive`."""
    arrived = state["arrival_n"] >= 0
    travelling = ~arrived
    late = elapsed > cutoff if inclusive else elapsed >= cutoff
    status = state["status"]
    status[travelling & gone] = LEFT
    run = travelling & ~gone
    status[run & late] = EXPIRED
    run &= ~late
    new = run & inside
    state["arrival_n"][new] = elapsed[new]
    state["resid_n"][new] = 0
    out = run & ~inside
    state["c_sum"][out] += c[out]
    state["c_n"][out] += 1
    status[run & at_end] = np.where(new, CAPPED, EXPIRED)[run & at_end]
    stay = arrived & inside & ~gone
    state["resid_n"][stay] += 1
    leave = arrived & ~stay
    if stop_at_exit:
        status[leave] = EXITED
    else:
        status[leave & gone] = EXITED
        on = leave & ~gone
        state["c_sum"][on] += c[on]
        state["c_n"][on] += 1
        stay = stay | on
    status[stay & ((elapsed >= horizon) | at_end)] = CAPPED
    return state
