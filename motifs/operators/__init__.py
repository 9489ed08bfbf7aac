"""Rounds of the miner: partitioning, local mining, bound, lattice, recount."""
