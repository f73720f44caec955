"""Registered queries, their SQL counterparts, and experiment runners."""
