"""Operations on links, crawls, hit lists, scores and ranks, and lookups."""
