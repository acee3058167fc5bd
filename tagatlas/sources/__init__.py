"""Sources: tables, message adapters and files."""
