"""Experiment workloads on the given tables, as queries and as brute-force SQL."""

from pagesieve.workloads import apps, churn, copies, fields, report

QUERIES = {**copies.QUERIES, **apps.QUERIES, **fields.QUERIES, **churn.QUERIES, **report.QUERIES}
ORACLES = {**copies.ORACLES, **apps.ORACLES, **fields.ORACLES, **churn.ORACLES, **report.ORACLES}
