"""Session set-up, scratch tables and the registered queries."""
