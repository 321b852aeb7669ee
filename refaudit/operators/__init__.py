"""Methods on star queries: evidence tables, answers, reports, estimates, cubes, audits."""
