"""Driver-side planning: networks, shared plans, costs and schedules. No Spark in here."""
