"""Graph views of tables, generators and edge files."""
