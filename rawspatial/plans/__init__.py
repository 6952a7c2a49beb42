"""Query plans over features, and the SQL surface."""
