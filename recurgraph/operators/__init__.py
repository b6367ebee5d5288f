"""Graph operators over temporal edge tables."""
