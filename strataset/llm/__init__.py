"""Training-data operators: each module keeps a general operator; registry.py has the thin queries."""
