"""Miners to compare with: levelwise, serial split, single node, brute force."""
