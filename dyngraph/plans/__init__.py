"""How tables are kept, ordered and spread: durable tables, range order, salting, versioned lake."""
