"""Physical plans: block tables, routing of queries to blocks, cost measures."""
