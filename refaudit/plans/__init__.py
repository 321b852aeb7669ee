"""Order choice, SQL front end and the one-call engine."""
