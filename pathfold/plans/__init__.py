"""Choice of method, cost meters and the registered queries."""
