"""Reading relations and keeping value sets."""
