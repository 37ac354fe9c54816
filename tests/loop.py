"""The walk as a plain loop over numpy arrays: what the set-at-a-time searches must equal."""

import numpy as np


def walk(vectors, ids, query, directions, k, cap, c, x_star):
    delta2 = (((vectors - query) @ directions.T) ** 2).sum(axis=1)
    dist2 = ((vectors - query) ** 2).sum(axis=1)
    best, fetched, reason = [], 0, None
    for i in np.lexsort((ids, delta2)):
        if fetched == cap:
            break
        if len(best) == k and c * c * delta2[i] > x_star * best[-1][0]:
            reason = "confidence_pre"
            break
        fetched += 1
        if len(best) < k or dist2[i] < best[-1][0]:
            best = sorted([*best, (dist2[i], ids[i])])[:k]
            if len(best) == k and c * c * delta2[i] > x_star * best[-1][0]:
                reason = "confidence_post"
                break
    return [int(i) for _, i in best], fetched, reason or ("exhausted" if fetched == len(ids) else "cap")
