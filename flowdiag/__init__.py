"""flowdiag: exact data-parallel jobs, their diagnosis from task metrics, and adaptive re-configuration."""
