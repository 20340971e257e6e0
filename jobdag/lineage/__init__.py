"""From logs of operations to dependencies between jobs."""
