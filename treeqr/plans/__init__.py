"""What a factorization will do, before any data: domains, merge trees, tasks, dependences and schedules."""
