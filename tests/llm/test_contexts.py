from routegrid.llm import pii

from .helpers import frame, rows_of


def test_repeats_and_longer_words_do_not_silence_a_context(spark):
    seeds = [f"reach the member tel: person{i}@host{i}.org and more" for i in range(6)]
    again = [f"note {n} on the member tel: person1@host1.org here" for n in "abcdefgh"]
    copies = ["one group of copies with tel: person2@host2.org in it"] * 40
    longer = [f"our hotel: rooms, hostel: beds, motel: keys and tel: person{i}@host{i}.org" for i in range(6, 9)]
    texts = [*seeds, *again, *copies, *longer, "reach the member tel: person.at.host77 and more", "plain words 12345678 in clean text"]
    found = rows_of(pii.find_personal_data(frame(spark, texts)))
    at = texts[-2].index("person.at")
    assert found[len(texts) - 2]["spans"] == f"ctx:{at}:{at + len('person.at.host77')}"
    assert found[len(texts) - 1]["n_discovered"] == 0


def test_a_common_word_stays_unsure(spark):
    seeds = [f"write to person{i}@host{i}.org when you want to go to town" for i in range(6)]
    found = pii.find_personal_data(frame(spark, [*seeds, "come to room12345 when you want to go to town"] * 5))
    assert {r["n_discovered"] for r in found.collect()} == {0}
