"""Row-per-device simulation of gossip: matching, sums, dissemination, opening, bounds."""
