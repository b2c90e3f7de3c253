"""A simulation of top-k over secret shares held by three servers.

All shares live in one job, so nothing here is confidential. What runs is the protocol itself: gates on shares, sorting networks, scans
and joins (``protocol``), with sizes that depend on public values only; its costs are counted as the gates run.
"""
